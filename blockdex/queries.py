"""Registered queries: every method and measure on the given tables, each with SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads
from .functions import codes, formulas
from .functions.text import hash60, keep_share, occurrences, packed, words
from .operators import accumulate, build, inverted, maintain, measures, ranks, search, splitters, store, vocabulary
from .operators.build import BuildSpec
from .operators.lists import STRATEGIES, ListIndex
from .operators.store import SlotStore, StorePolicy
from .scratch import materialise, path as scratch_path, running_total
from .sources.collections import collection, table
from .streaming import updates

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
K, K_SMALL, SEED = 200, 64, 42

# ---- SQL shared by the oracles -------------------------------------------------

_W = r"list_filter(string_split_regex(lower({}), '[^\p{{L}}\p{{N}}]+'), lambda x: x <> '')"
_STRIP = r"regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&[#a-zA-Z0-9]+;', ' ', 'g')"


def _occ(table_: str = "documents", id_: str = "doc_id", text: str = "coalesce(text, '')") -> str:
    return f"w0 as (select {id_} as doc_id, {_W.format(text)} as w from {table_}), occ as (select doc_id, unnest(range(1, len(w) + 1))::INTEGER as pos, unnest(w) as word from w0)"


_OCC = _occ()
_VOCAB = _OCC + ", vocab as (select word, count(*)::BIGINT as cf, count(distinct doc_id)::BIGINT as df from occ group by word)"
_CUM = _VOCAB + ", cum as (select word, cf, df, (sum(cf) over (order by word))::BIGINT as cum, (sum(cf) over ())::BIGINT as n from vocab)"


def _h60(expr: str) -> str:
    return f"('0x' || substr(md5({expr}), 1, 15))::BIGINT"


def _keep(share: float, expr: str) -> str:
    return f"({_h60(expr)} % 1000000) < {round(share * 1_000_000)}"


def _bounds(k: int, name: str = "b") -> str:
    """Full-pass boundaries (block_id, lo, hi) from cum."""
    return f"{name}0 as (select case when min(word) = (select min(word) from cum) then '' else min(word) end as lo from cum group by ((cum - cf) * {k}) // n), {name} as (select (row_number() over (order by lo) - 1)::INTEGER as block_id, lo, lead(lo) over (order by lo) as hi from {name}0)"


_POST = _CUM + ", " + _bounds(K) + f", vb as (select v.word, v.cf, v.df, b.block_id, {_h60('v.word')} as word_id from vocab v asof join b on v.word >= b.lo), post as (select vb.block_id, o.doc_id, o.pos, vb.word_id, o.word from occ o join vb on o.word = vb.word)"
_COUNTS = _POST + ", cnt as (select block_id, word_id, count(*)::BIGINT as n, max(doc_id * 1048576 + pos) as last from post group by all)"
_EXACT = "select block_id, word_id, n, row_number() over (partition by block_id order by n desc, word_id) as rank from cnt"
_MTF = "select block_id, word_id, n, row_number() over (partition by block_id order by last desc) as rank from cnt"
_GAMMA = "(2 * (length(bin({})) - 1) + 1)"


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = "with " + sql if not sql.lstrip().startswith(("select", "with")) else sql
        return f

    return add


def _docs(spark, d) -> DataFrame:
    return collection(spark, d)


def _occs(spark, d) -> DataFrame:
    return occurrences(build.spread(collection(spark, d)))


def _vocab(spark, d) -> DataFrame:
    return vocabulary.frequencies(_occs(spark, d))


_COUNTED: dict[tuple, tuple] = {}


def _full(spark, d, k=K) -> tuple[DataFrame, DataFrame]:
    """(vocabulary, full-pass boundaries), made once a session for a folder."""
    key = (spark.sparkContext.applicationId, d, k)
    if key not in _COUNTED:
        v = materialise(_vocab(spark, d), "vocab")
        _COUNTED[key] = v, materialise(splitters.from_counts(v, k), "bounds")
    return _COUNTED[key]


def _postings(spark, d, k=K) -> DataFrame:
    _, b = _full(spark, d, k)
    return splitters.postings(_occs(spark, d), b, vocabulary.word_id())


def _rows(spark, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame([tuple(r.values()) for r in rows], list(rows[0]))


# ---- collections and vocabularies ------------------------------------------------


@query(f"{_VOCAB} select (select count(*) from documents) as docs, (select sum(octet_length(encode(text)))::BIGINT from documents) as bytes, sum(cf)::BIGINT as occurrences, count(*) as distinct_words, count(*) filter (where cf = 1) as singletons, round(sum(cf) / (select count(*) from documents), 6) as mean_occurrences from vocab")
def coll_summary(spark, d):
    return measures.collection_summary(_docs(spark, d), _vocab(spark, d))


def _digest(occ: DataFrame) -> DataFrame:
    return occ.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.max("pos").alias("last"), F.sum(F.pmod(hash60(F.col("word"), F.col("pos")), F.lit(1_000_003))).alias("digest"))


_DIGEST = f" select doc_id, count(*) as n, max(pos) as last, sum({_h60(chr(119) + 'ord || ' + chr(39) + '/' + chr(39) + ' || pos')} % 1000003)::BIGINT as digest from occ group by doc_id"


@query(_OCC + _DIGEST)
def occ_tokens(spark, d):
    return _digest(_occs(spark, d))


@query(_occ("pages", "page_id", _STRIP) + _DIGEST)
def occ_pages(spark, d):
    return _digest(occurrences(collection(spark, d, "pages")))


@query(_occ("conversations", "conv_id * 1000 + turn") + _DIGEST)
def occ_conversations(spark, d):
    return _digest(occurrences(collection(spark, d, "conversations")))


@query(_VOCAB + " select * from vocab")
def vocab_cf_df(spark, d):
    return _vocab(spark, d)


@query(_VOCAB + " select * from vocab order by cf desc, word limit 50")
def stop_words(spark, d):
    return vocabulary.stop_words(_vocab(spark, d), 50)


@query(f"{_VOCAB} select word, cf, df, {_h60('word')} as word_id from vocab")
def word_id_hash(spark, d):
    return _vocab(spark, d).withColumn("word_id", vocabulary.word_id())


@query(_VOCAB + " select word, (row_number() over (order by word) - 1)::BIGINT as word_id from vocab")
def word_id_dense(spark, d):
    return vocabulary.dense_ids(_vocab(spark, d)).select("word", "word_id")


@query("select * from (values (64, 6074001000.0), (60, 1518500250.0), (32, 92683.0)) t(bits, safe) where false union all select b::BIGINT, round((1 + sqrt(8 * pow(2::DOUBLE, b))) / 2, 3) from (values (32), (40), (60), (64)) v(b)")
def collisions_expected(spark, d):
    return _rows(spark, [{"bits": b, "safe": round(formulas.max_vocabulary(b), 3)} for b in (32, 40, 60, 64)])


@query(f"{_VOCAB} select {_h60('word')} % 1048576 as word_id, count(*) as words from vocab group by 1 having count(*) > 1")
def collisions_found(spark, d):
    """Ids cut to 20 bits, where collisions are many."""
    return vocabulary.collisions(_vocab(spark, d).withColumn("word_id", F.pmod(vocabulary.word_id(), F.lit(1 << 20))))


@query(_OCC + ", p as (select distinct doc_id % 16 as part, word from occ), q as (select word, count(*) as n from p group by word) select sum(n)::BIGINT as split_words, count(*) as whole_words, round(sum(n) / count(*), 6) as ratio from q")
def vocab_split_ratio(spark, d):
    return vocabulary.split_ratio(_occs(spark, d), 16)


@query(_VOCAB + " select * from vocab")
def vocab_merge_fragments(spark, d):
    occ = _occs(spark, d)
    return vocabulary.merge_fragments([vocabulary.frequencies(occ.filter(F.pmod("doc_id", F.lit(4)) == k)) for k in range(4)])


def _with_runs(spark, d, n_runs: int = 4) -> tuple[DataFrame, int]:
    """Occurrences with run_id; documents' word counts are taken once a session."""
    docs = build.spread(_docs(spark, d))
    key = (spark.sparkContext.applicationId, d, n_runs, "runs")
    if key not in _COUNTED:
        counts = materialise(measures.token_counts(docs), "counts")
        memory = max(1, -(-(counts.agg(F.sum("n")).first()[0] or 0) // n_runs))
        _COUNTED[key] = materialise(build.runs(docs, memory, counts), "runs"), memory
    run_of, memory = _COUNTED[key]
    return occurrences(docs).join(run_of, "doc_id"), memory


_RUNS = _OCC + ", tc as (select doc_id, len(w)::BIGINT as n from w0), m as (select greatest(1, ((sum(n) + 3) // 4))::BIGINT as memory from tc), runs as (select doc_id, (((sum(n) over (order by doc_id)) - n) // (select memory from m))::INTEGER as run_id from tc)"


def _per_run(spark, d) -> tuple[DataFrame, DataFrame]:
    occ, _ = _with_runs(spark, d)
    return occ, materialise(occ.groupBy("run_id", "word").agg(F.count(F.lit(1)).alias("cf")), "per_run")


@query(_VOCAB + " select word, cf, 1::BIGINT as ids, cf as postings from vocab")
def vocab_bounded(spark, d):
    """A vocabulary held to a third of its size: postings carry the ids their run gave, which are set
    right, and every word's postings then have one id, its own."""
    occ, per = _per_run(spark, d)
    limit = max(10, per.select("word").distinct().count() // 3)
    ids, given, _ = vocabulary.bounded(per, 4, limit)
    written = occ.join(given.select("run_id", "word", F.col("given_id").alias("word_id")), ["run_id", "word"]).select("run_id", "doc_id", "pos", "word", "word_id")
    fixed = vocabulary.repaired(written, given).join(ids.withColumnRenamed("word_id", "own"), "word")
    return fixed.groupBy("word").agg(F.count(F.lit(1)).alias("cf"), F.countDistinct("word_id").alias("ids"), F.count_if(F.col("word_id") == F.col("own")).alias("postings"))


@query()
def vocab_bounded_ledger(spark, d):
    """Ids repaired, words read again and seconds, by limit."""
    _, per = _per_run(spark, d)
    total = per.select("word").distinct().count()
    rows = []
    for share in (0.5, 0.33, 0.25, 0.2):
        _, _, led = vocabulary.bounded(per, 4, max(10, int(total * share)))
        rows += [{"share": share, **r} for r in led]
    return _rows(spark, rows)


# ---- boundaries --------------------------------------------------------------


@query(f"{_CUM}, {_bounds(K)} select * from b")
def boundaries_full(spark, d):
    return splitters.from_counts(_vocab(spark, d), K)


@query(f"{_CUM}, {_bounds(K_SMALL)} select * from b")
def boundaries_full_k64(spark, d):
    return splitters.from_counts(_vocab(spark, d), K_SMALL)


@query(f"{_CUM}, c0 as (select min(word) as lo from cum group by ((cum - cf) * {K}) // n union select word from cum where cf * {K} >= n union select word || chr(1) from cum where cf * {K} >= n), c as (select case when lo = (select min(lo) from c0) then '' else lo end as lo from c0) select (row_number() over (order by lo) - 1)::INTEGER as block_id, lo, lead(lo) over (order by lo) as hi from c")
def boundaries_heavy(spark, d):
    return splitters.from_counts(_vocab(spark, d), K, isolate=True)


def _sample_sql(sample: str, k: int) -> str:
    return f"smp as ({sample}), sv as (select word, count(*) as cf from smp group by word), sc as (select word, cf, (sum(cf) over (order by word))::BIGINT as cum, (sum(cf) over ())::BIGINT // {k} as s from sv), sb as (select word as lo from sc where s = 0 or least(cum // greatest(s, 1), {k} - 1) > least((cum - cf) // greatest(s, 1), {k} - 1) union select ''), b as (select (row_number() over (order by lo) - 1)::INTEGER as block_id, lo, lead(lo) over (order by lo) as hi from sb)"


_PLACE = "'42/' || doc_id || '/' || pos"


@query(f"{_OCC}, {_sample_sql('select * from occ where ' + _keep(0.1, _PLACE), K_SMALL)} select * from b")
def boundaries_random_hash(spark, d):
    return splitters.from_sample(splitters.random_sample(_occs(spark, d), 0.1), K_SMALL)


@query(f"{_OCC}, {_sample_sql('select * from occ order by ' + _h60(_PLACE) + ', doc_id, pos limit 8192', K_SMALL)} select * from b")
def boundaries_random_fixed(spark, d):
    return splitters.from_sample(splitters.fixed_sample(_occs(spark, d), 8192), K_SMALL)


_AREA_LEN = max(1, round(128 * K_SMALL / (100 * 0.5)))
_AREA = f"cw as (select doc_id, greatest(n_chars, 0) as w, (sum(greatest(n_chars, 0)) over (order by doc_id))::BIGINT as cum, (sum(greatest(n_chars, 0)) over ())::BIGINT as total from documents), darts as (select i as passage, {_h60(chr(39) + '42/dart/' + chr(39) + ' || i')} % (select max(total) from cw) as spot from range(100) t(i)), ch as (select doc_id, passage from darts join cw on spot >= cum - w and spot < cum), tx as (select ch.doc_id, passage, w0.w, ({_h60(chr(39) + '42/start/' + chr(39) + ' || passage')} % len(w0.w))::INTEGER as first from ch join w0 using (doc_id) where len(w0.w) > 0), pc as (select doc_id, passage, first, w[first + 1 : first + {_AREA_LEN}] as w from tx), po as (select doc_id, passage, (first + unnest(range(1, len(w) + 1)))::INTEGER as pos, unnest(w) as word from pc)"


@query(f"{_OCC}, {_AREA}, {_sample_sql('select * from po where ' + _keep(0.5, chr(39) + '42/' + chr(39) + ' || passage || ' + chr(39) + '/' + chr(39) + ' || pos'), K_SMALL)} select * from b")
def boundaries_area(spark, d):
    return splitters.from_sample(splitters.area_sample(table(spark, d, "documents"), K_SMALL, 128, passages=100, keep=0.5), K_SMALL)


@query(f"{_OCC}, {_sample_sql('select * from occ where ' + _keep(0.2, chr(39) + '42/' + chr(39) + ' || doc_id'), K_SMALL)} select * from b")
def boundaries_doc_sample(spark, d):
    return splitters.from_sample(occurrences(splitters.sample_documents(_docs(spark, d), 0.2)), K_SMALL)


@query()
def boundaries_spark_range(spark, d):
    return splitters.by_spark_ranges(_occs(spark, d), K_SMALL)


@query()
def boundaries_sketch(spark, d):
    return splitters.by_quantile_sketch(_occs(spark, d), K_SMALL)


@query("select * from (values (1.25), (1.5), (2.0)) v(a), lateral (select min(s)::BIGINT as s from range(1, 6000) t(s) where 1e10 * exp(-s * (a - ln(a) - 1)) <= 1e-10) q")
def sample_plan(spark, d):
    return _rows(spark, [{"a": a, "s": formulas.plan_sample(1e10, 2000, a)} for a in (1.25, 1.5, 2.0)])


@query("select s::BIGINT as s, round(log10(1e10 * exp(-s * (1.5 - ln(1.5) - 1))), 6) as main_log10, round(log10(1e10) - s * (1.5 * 1999 / 2000 - 1 - ln(1.5) - ln(s) / s) / ln(10), 6) as finite_log10 from (values (256), (512), (1024)) v(s)")
def lemma_bound(spark, d):
    from math import log10

    return _rows(spark, [{"s": s, "main_log10": round(log10(formulas.failure_bound(1e10, 2000, 1.5, s)), 6), "finite_log10": round(log10(formulas.failure_bound(1e10, 2000, 1.5, s, "finite")), 6)} for s in (256, 512, 1024)])


_ASSIGN = f"{_CUM}, {_bounds(K)} select v.word, v.cf, b.block_id from vocab v asof join b on v.word >= b.lo"


@query(_ASSIGN)
def block_assign_search(spark, d):
    v, b = _full(spark, d)
    return splitters.assign_by_search(v.select("word", "cf"), b)


@query(_ASSIGN)
def block_assign_gram3(spark, d):
    v, b = _full(spark, d)
    return splitters.assign_by_gram(v.select("word", "cf"), b)


@query(_ASSIGN)
def block_assign_asof(spark, d):
    v, b = _full(spark, d)
    return splitters.assign_as_of(v.select("word", "cf"), b)


_SIZES = _POST + ", sizes as (select block_id, count(*) as words, sum(cf)::BIGINT as size, max(cf) as top_cf from vb group by block_id)"


def _sizes(spark, d, k=K) -> DataFrame:
    v, b = _full(spark, d, k)
    return measures.block_sizes(splitters.assign_by_search(v, b))


@query(_SIZES + " select * from sizes")
def block_sizes(spark, d):
    return _sizes(spark, d)


_IDEAL = "((select sum(size) from sizes)::DOUBLE / 200)"
_DEV = f"select count(*) as blocks, round(100 * sqrt(avg(pow(size - {_IDEAL}, 2))) / {_IDEAL}, 6) as deviation_pct, round(max(size) / {_IDEAL}, 6) as max_ratio from sizes"


@query(f"{_SIZES} {_DEV}")
def block_deviation(spark, d):
    return measures.deviation(materialise(_sizes(spark, d), "sizes"), K)


@query(f"{_SIZES} {_DEV} where top_cf < {_IDEAL}")
def block_deviation_light(spark, d):
    return measures.deviation(materialise(_sizes(spark, d), "sizes"), K, without_heavy=True)


@query(f"{_OCC}, stop as (select word from occ group by word order by count(*) desc, word limit 50), vocab as (select word, count(*)::BIGINT as cf from occ where word not in (select word from stop) group by word), cum as (select word, cf, (sum(cf) over (order by word))::BIGINT as cum, (sum(cf) over ())::BIGINT as n from vocab), sizes as (select sum(cf)::BIGINT as size from cum group by ((cum - cf) * {K}) // n) {_DEV}")
def block_deviation_nostop(spark, d):
    occ = _occs(spark, d)
    v = materialise(vocabulary.frequencies(vocabulary.without_words(occ, vocabulary.stop_words(_vocab(spark, d), 50))), "vocab")
    return measures.deviation(materialise(measures.block_sizes(splitters.assign_by_search(v, materialise(splitters.from_counts(v, K), "bounds"))), "sizes"), K)


@query(f"{_CUM}, {_sample_sql('select * from occ where ' + _keep(0.1, _PLACE), K_SMALL)}, ss as (select count(*) as words, sum(cf)::BIGINT as size from vocab v asof join b on v.word >= b.lo group by b.block_id), fs as (select sum(cf)::BIGINT as size from cum group by ((cum - cf) * {K_SMALL}) // n), a as (select row_number() over (order by size desc) as r, size as p from ss), f as (select row_number() over (order by size desc) as r, size as q from fs), j as (select coalesce(p, 1) as p, coalesce(q, 1) as q from a full join f using (r)), x as (select p / sum(p) over () as p, q / sum(q) over () as q from j) select round(sum(p * ln(p / q)), 6) as divergence from x")
def block_divergence(spark, d):
    """Random sample against the full pass, k = 64."""
    v, b = _full(spark, d, K_SMALL)
    s = materialise(splitters.from_sample(splitters.random_sample(_occs(spark, d), 0.1), K_SMALL), "bounds")
    own, ref = (materialise(measures.block_sizes(splitters.assign_by_search(v, x)), "sizes") for x in (s, b))
    return measures.divergence(own, ref)


# ---- accumulation, inverted lists, caches --------------------------------------


_POST_OUT = _POST + " select block_id, doc_id, pos, word_id from post"


@query(_POST_OUT)
def postings_one_level(spark, d):
    return accumulate.accumulate(_postings(spark, d), K, 1).select("block_id", "doc_id", "pos", "word_id")


@query(_POST_OUT)
def postings_two_level(spark, d):
    return accumulate.accumulate(_postings(spark, d), K, 2).select("block_id", "doc_id", "pos", "word_id")


@query(_POST_OUT)
def postings_three_level(spark, d):
    return accumulate.accumulate(_postings(spark, d), K, 3).select("block_id", "doc_id", "pos", "word_id")


@query(_OCC + " select word, doc_id, pos from occ")
def inverted_accumulate(spark, d):
    return accumulate.accumulate_inverted(_occs(spark, d)).select("word", "doc_id", "pos")


@query(_OCC + " select word, doc_id, pos from occ")
def inverted_by_sort(spark, d):
    return accumulate.invert_by_sort(_occs(spark, d)).select("word", "doc_id", "pos")


_LISTS = _OCC + " select word, doc_id, count(*) as tf, string_agg(pos, ',' order by pos) as positions from occ group by word, doc_id"


def _shown(lists: DataFrame) -> DataFrame:
    return lists.select("word", "doc_id", "tf", F.array_join(F.transform("positions", lambda x: x.cast("string")), ",").alias("positions"))


@query(_LISTS)
def inverted_lists(spark, d):
    return _shown(accumulate.inverted_lists(_occs(spark, d)))


@query(_OCC + " select word, doc_id, count(*) as tf from occ group by word, doc_id")
def inverted_doc_level(spark, d):
    return accumulate.inverted_lists(_occs(spark, d), "doc")


@query(_LISTS)
def inverted_single_pass(spark, d):
    return _shown(inverted.merge(inverted.run_lists(_with_runs(spark, d)[0])))


@query(_LISTS)
def inverted_tiered(spark, d):
    return _shown(inverted.merge(inverted.run_lists(_with_runs(spark, d)[0]), "tiered", fan=2))


@query(_LISTS)
def inverted_partitioned(spark, d):
    return _shown(inverted.merge(inverted.run_lists(_with_runs(spark, d)[0]), "partitioned"))


@query(_POST_OUT)
def block_from_inverted(spark, d):
    _, b = _full(spark, d)
    return inverted.blocks_from(accumulate.inverted_lists(_occs(spark, d)), b).select("block_id", "doc_id", "pos", "word_id")


@query(_VOCAB + ", g as (select cf, case when cf <= 1 then 1 else 1::BIGINT << length(bin(cf - 1)) end as cap from vocab) select count(*) as lists, sum(cf)::BIGINT as used, sum(cap)::BIGINT as capacity, sum(cap - 1)::BIGINT as copied from g")
def growth_waste(spark, d):
    return accumulate.growth_waste(_vocab(spark, d)).agg(F.count(F.lit(1)).alias("lists"), F.sum("size").alias("used"), F.sum("capacity").alias("capacity"), F.sum("copied").alias("copied"))


@query(_VOCAB + ", l as (with recursive r(c) as (select 1::BIGINT union all select greatest(c + 1, ceil(c * 1.5)::BIGINT) from r where c < 1000000000) select c from r), g as (select cf, (select min(c) from l where c >= cf) as cap, (select coalesce(sum(c), 0) from l where c < cf) as copied from vocab) select 'factor' as policy, count(*) as lists, sum(cf)::BIGINT as used, sum(cap)::BIGINT as capacity, sum(copied)::BIGINT as copied from g union all select 'exact', count(*), sum(cf)::BIGINT, sum(cf)::BIGINT, 0::BIGINT from vocab")
def growth_policies(spark, d):
    """Room and copying of arrays that grow by half, and of arrays of known size."""
    out = None
    v = _vocab(spark, d)
    for policy in ("factor", "exact"):
        row = accumulate.growth_waste(v, policy).agg(F.lit(policy).alias("policy"), F.count(F.lit(1)).alias("lists"), F.sum("size").alias("used"), F.sum("capacity").alias("capacity"), F.sum("copied").cast("bigint").alias("copied"))
        out = row if out is None else out.unionByName(row)
    return out


@query("select k::BIGINT as k, round(greatest(0, 1 - 128.0 / k), 6) as one_level, round(2 * greatest(0, 1 - 128.0 / sqrt(k)), 6) as two_level, round(2 - 128.0 / k * 1.5, 6) as speedup from (values (500), (1000), (2000), (10000), (100000)) v(k)")
def cache_model(spark, d):
    return _rows(spark, [{"k": k, "one_level": round(formulas.cache_misses(1, k, 128), 6), "two_level": round(formulas.cache_misses(1, k, 128, 2), 6), "speedup": round(formulas.two_level_speedup(k, 128, 4), 6)} for k in (500, 1000, 2000, 10000, 100000)])


@query("select c::BIGINT as c, alpha, round(case when alpha = 1 then ln(c) / ln(1000000) else (pow(c, 1 - alpha) - 1) / (pow(1000000, 1 - alpha) - 1) end, 6) as ratio from (values (128), (1024)) v(c), (values (1.0::DOUBLE), (1.1), (1.2)) a(alpha)")
def zipf_hit_ratio(spark, d):
    return _rows(spark, [{"c": c, "alpha": a, "ratio": round(formulas.zipf_hit_ratio(c, 1_000_000, a), 6)} for c in (128, 1024) for a in (1.0, 1.1, 1.2)])


_TRACE = _POST + ", tr as (select doc_id * 1048576 + pos as seq, block_id as list_id from post)"
_DIRECT = ", a as (select list_id % 16 as s, seq, list_id, lag(list_id) over (partition by list_id % 16 order by seq) as p from tr), f as (select * from a where p is null or p <> list_id)"


def _trace(spark, d) -> DataFrame:
    return materialise(accumulate.trace(_postings(spark, d)), "trace")


@query(_TRACE + _DIRECT + " select (select count(*) from tr) as accesses, (select count(*) from tr) - count(*) as hits, count(*) as misses from f")
def cache_sim_direct(spark, d):
    return accumulate.cache_two_way(_trace(spark, d), 16, 1)


@query(_TRACE + _DIRECT + ", g as (select *, lag(list_id, 2) over (partition by s order by seq) as q from f) select (select count(*) from tr) as accesses, (select count(*) from tr) - count(*) as hits, count(*) as misses from g where q is null or q <> list_id")
def cache_sim_2way(spark, d):
    return accumulate.cache_two_way(_trace(spark, d), 16, 2)


@query(_TRACE + _DIRECT + ", g as (select *, lag(list_id, 2) over (partition by s order by seq) as q from f), m as (select s, count(*) as misses from g where q is null or q <> list_id group by s), t as (select list_id % 16 as s, count(*) as accesses from tr group by 1) select t.s::BIGINT as s, accesses, misses from t join m using (s)")
def cache_sim_lru(spark, d):
    """The general simulator with two ways."""
    return accumulate.cache_lru(_trace(spark, d), 16, 2)


# ---- compression ---------------------------------------------------------------


@query(_POST + ", r as (select block_id, doc_id, count(*) as freq from post group by all) select block_id, doc_id, freq, doc_id - coalesce(lag(doc_id) over (partition by block_id order by doc_id), -1) as doc_gap from r")
def doc_gaps(spark, d):
    return ranks.doc_runs(_postings(spark, d))


@query(_POST + " select block_id, doc_id, pos, word_id, (pos - coalesce(lag(pos) over (partition by block_id, doc_id order by pos), 0))::INTEGER as pos_gap from post")
def pos_gaps(spark, d):
    return ranks.with_gaps(_postings(spark, d)).select("block_id", "doc_id", "pos", "word_id", "pos_gap")


@query(f"{_POST}, r as (select block_id, doc_id, count(*) as freq from post group by all), g as (select doc_id - coalesce(lag(doc_id) over (partition by block_id order by doc_id), -1) as gap from r) select count(*) as n, sum({_GAMMA.format('gap')})::BIGINT as gamma_bits, sum((length(bin(gap)) + 6) // 7)::BIGINT as vbyte_bytes, sum((gap - 1) // 16 + 5)::BIGINT as rice4_bits from g")
def code_sizes(spark, d):
    gap = F.col("doc_gap")
    return ranks.doc_runs(_postings(spark, d)).agg(F.count(F.lit(1)).alias("n"), F.sum(codes.gamma_bits(gap)).alias("gamma_bits"), F.sum(codes.vbyte_bytes(gap)).alias("vbyte_bytes"), F.sum(codes.rice_bits(gap, 4)).alias("rice4_bits"))


@query(f"{_COUNTS} {_EXACT}")
def ranks_exact(spark, d):
    return ranks.by_frequency(_postings(spark, d)).select("block_id", "word_id", "n", F.col("rank").cast("bigint").alias("rank"))


@query(f"{_COUNTS} {_MTF}")
def ranks_mtf(spark, d):
    return ranks.by_last_use(_postings(spark, d)).select("block_id", "word_id", "n", F.col("rank").cast("bigint").alias("rank"))


_REFINED = f", dr as (select block_id, word_id, row_number() over (partition by block_id order by {_h60(_PLACE)}, doc_id, pos) as r from post), sn as (select distinct block_id, word_id from dr where r <= 64), rf as (select c.*, case when s.word_id is null then 1 else 0 end as late from cnt c left join sn s using (block_id, word_id)), refined as (select block_id, word_id, n, row_number() over (partition by block_id order by late, case when late = 0 then -n else -last end, word_id) as rank from rf)"


@query(_COUNTS + _REFINED + " select * from refined")
def ranks_mtf_refined(spark, d):
    return ranks.by_sample_then_use(_postings(spark, d)).select("block_id", "word_id", "n", F.col("rank").cast("bigint").alias("rank"))


@query()
def ranks_mtf_adaptive(spark, d):
    """Bits of the ranks that words have when they are used, by block, beside the number of postings."""
    from .functions.codes import gamma_bits

    r = ranks.adaptive(_postings(spark, d))
    return r.groupBy("block_id").agg(F.count(F.lit(1)).alias("n"), F.sum(gamma_bits(F.col("rank"))).alias("bits"), F.max("rank").alias("top"))


@query(f"{_occ('benchmark', 'item_id')}, p as (select doc_id, pos, word, doc_id * 1048576 + pos as seq from occ), q as (select *, lag(seq) over (partition by word order by seq) as prev, lead(seq) over (partition by word order by seq) as next from p), r as (select *, coalesce(sum(case when prev is null then 1 else 0 end) over (order by seq rows between unbounded preceding and 1 preceding), 0)::BIGINT as known from q) select doc_id, pos, word, case when prev is null then known + 1 else 1 + (select count(*) from r x where x.seq > r.prev and x.seq < r.seq and (x.next is null or x.next > r.seq)) end as rank from r")
def ranks_mtf_adaptive_small(spark, d):
    """The small collection as one block, in stretches of 7 documents: what SQL can check."""
    occ = occurrences(collection(spark, d, "benchmark"))
    p = occ.select(F.lit(0).alias("block_id"), "doc_id", "pos", F.col("word").alias("word_id"))
    return ranks.adaptive(p, 7).select("doc_id", "pos", F.col("word_id").alias("word"), "rank")


@query(f"{_COUNTS}, e as ({_EXACT}) select block_id, string_agg(word_id, ',' order by rank) as words from e group by block_id")
def codebooks(spark, d):
    return ranks.codebook(ranks.by_frequency(_postings(spark, d))).select("block_id", F.array_join(F.transform("words", lambda x: x.cast("string")), ",").alias("words"))


_BITS = f"{_COUNTS}{_REFINED}, e as ({_EXACT}), t as ({_MTF}), r as (select block_id, doc_id, count(*) as freq from post group by all), dg as (select freq, doc_id - coalesce(lag(doc_id) over (partition by block_id order by doc_id), -1) as gap from r), pg as (select pos - coalesce(lag(pos) over (partition by block_id, doc_id order by pos), 0) as gap from post), bits as (select (select count(*) from post) as n, (select sum({_GAMMA.format('gap')}) from dg)::BIGINT as doc_bits, (select sum({_GAMMA.format('freq')}) from dg)::BIGINT as freq_bits, (select sum({_GAMMA.format('gap')}) from pg)::BIGINT as pos_bits, (select sum(n * {_GAMMA.format('rank')}) from e)::BIGINT as exact_bits, (select sum(n * {_GAMMA.format('rank')}) from t)::BIGINT as mtf_bits, (select sum(n * {_GAMMA.format('rank')}) from refined)::BIGINT as refined_bits)"


def _bits(spark, d) -> DataFrame:
    p = materialise(_postings(spark, d), "postings")
    total = lambda r, name: r.agg(ranks.rank_bits(r).alias(name))
    s = ranks.stream_bits(p, ranks.by_frequency(p)).agg(F.sum("n").alias("n"), F.sum("doc_bits").alias("doc_bits"), F.sum("freq_bits").alias("freq_bits"), F.sum("pos_bits").alias("pos_bits"), F.sum("rank_bits").alias("exact_bits"))
    return s.crossJoin(F.broadcast(total(ranks.by_last_use(p), "mtf_bits"))).crossJoin(F.broadcast(total(ranks.by_sample_then_use(p), "refined_bits")))


@query(f"{_BITS} select * from bits")
def bits_by_stream(spark, d):
    return _bits(spark, d)


@query(f"{_BITS} select round((mtf_bits - exact_bits) / (doc_bits + freq_bits + pos_bits + exact_bits), 6) as mtf_loss, round((refined_bits - exact_bits) / (doc_bits + freq_bits + pos_bits + exact_bits), 6) as refined_loss from bits")
def mtf_loss(spark, d):
    whole = F.col("doc_bits") + F.col("freq_bits") + F.col("pos_bits") + F.col("exact_bits")
    return _bits(spark, d).select(F.round((F.col("mtf_bits") - F.col("exact_bits")) / whole, 6).alias("mtf_loss"), F.round((F.col("refined_bits") - F.col("exact_bits")) / whole, 6).alias("refined_loss"))


@query(f"{_COUNTS}, bt as (select block_id, sum(n) as t, sum(n * log2(n)) as l from cnt group by block_id) select sum(t)::BIGINT as n, round(sum(t * log2(t) - l) / sum(t), 4) as block_word_bits, round((select log2(sum(n)) - sum(n * log2(n)) / sum(n) from cnt), 4) as word_bits from bt")
def entropy_block_vs_list(spark, d):
    """Bits a posting for the word within its block, against the word alone."""
    c = materialise(ranks.by_frequency(_postings(spark, d)).select("block_id", "word_id", "n", F.lit(0).alias("one")), "counts")
    b = ranks.entropy(c, "block_id").agg(F.sum("total").alias("n"), F.round(F.sum("bits") / F.sum("total"), 4).alias("block_word_bits"))
    w = ranks.entropy(c, "one").agg(F.round(F.sum("bits") / F.sum("total"), 4).alias("word_bits"))
    return b.crossJoin(F.broadcast(w))


@query("select i::BIGINT as i, s::BIGINT as s, round(1 - pow(1 - 0.1 / i, s), 6) as exact, round(1 - exp(-0.1 * s / i), 6) as approx from (values (1), (2), (4)) a(i), (values (50), (200)) b(s)")
def capture_probability(spark, d):
    return _rows(spark, [{"i": i, "s": s, "exact": round(formulas.capture_probability(0.1, i, s), 6), "approx": round(formulas.capture_probability(0.1, i, s, False), 6)} for i in (1, 2, 4) for s in (50, 200)])


@query("h as (select k, (select sum(1.0::DOUBLE / i) from range(1, k + 1) t(i)) as h from (values (100), (1000)) v(k)) select k::BIGINT as k, round((select sum(log2(i * h) / (i * h)) from range(1, k + 1) t(i)), 6) as entropy, round((select sum(log2(i) / (i * h)) from range(1, k + 1) t(i)), 6) as space, round((select sum(log2(i + h) / (i * h)) from range(1, k + 1) t(i)), 6) as mtf_bound from h")
def zipf_entropy(spark, d):
    return _rows(spark, [{"k": k, "entropy": round(formulas.zipf_entropy(k), 6), "space": round(formulas.zipf_space(k), 6), "mtf_bound": round(formulas.mtf_space_bound(k), 6)} for k in (100, 1000)])


@query(_POST_OUT)
def encode_roundtrip(spark, d):
    """Postings coded into segments and decoded again."""
    p = _postings(spark, d).withColumn("run_id", F.lit(0))
    return build.decode(build.encode(p, K)).select("block_id", "doc_id", "pos", "word_id")


@query()
def huffman_block_bits(spark, d):
    """Optimal prefix codes against gamma codes of frequency ranks, by block."""
    r = ranks.by_frequency(_postings(spark, d))

    import pandas as pd

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"block_id": [rows["block_id"].iloc[0]], "huffman_bits": [codes.huffman_bits(rows["n"].to_numpy())]})

    opt = r.groupBy("block_id").applyInPandas(run, "block_id int, huffman_bits bigint")
    return opt.join(r.groupBy("block_id").agg(ranks.rank_bits(r).alias("gamma_bits")), "block_id")


# ---- disk and space -------------------------------------------------------------


_RUNSIZES = _POST + _RUNS[len(_OCC):] + ", rs as (select run_id, block_id, count(*)::BIGINT as postings from post join runs using (doc_id) group by all)"


def _run_sizes(spark, d) -> DataFrame:
    occ, _ = _with_runs(spark, d)
    _, b = _full(spark, d)
    return materialise(build.run_sizes(splitters.assign_by_search(occ, b)), "run_sizes")


@query(f"{_RUNSIZES} select * from rs")
def run_block_sizes(spark, d):
    return _run_sizes(spark, d)


@query(f"{_RUNSIZES} select count(distinct run_id) as runs, count(*) as seeks, sum(postings)::BIGINT as postings from rs")
def seeks_inplace(spark, d):
    return _run_sizes(spark, d).agg(F.countDistinct("run_id").alias("runs"), F.count(F.lit(1)).alias("seeks"), F.sum("postings").alias("postings"))


_EST = f"{_POST}, smp as (select block_id, count(*) as postings from post where {_keep(0.2, chr(39) + '7/' + chr(39) + ' || doc_id')} group by block_id), sc as (select (select count(*) from post)::DOUBLE / (select sum(postings) from smp) as scale), act as (select block_id, count(*)::BIGINT as used from post group by block_id), est as (select a.block_id, coalesce(greatest(1, round(s.postings * (select scale from sc))), 0)::BIGINT as slot, used from act a left join smp s using (block_id)), er as (select *, (slot - used) / used as error from est)"


_EST5 = _EST.replace("< 200000", "< 50000")


def _estimates(spark, d) -> tuple[DataFrame, DataFrame]:
    p = materialise(_postings(spark, d), "postings")
    s = p.filter(keep_share(0.2, 7, F.col("doc_id")))
    scale = p.count() / max(1, s.count())
    est = build.estimated_slots(s.groupBy("block_id").agg(F.count(F.lit(1)).alias("postings")), scale)
    return est, p.groupBy("block_id").agg(F.count(F.lit(1)).alias("used"))


@query(f"{_EST} select block_id, slot, used, round(error, 6) as error from er")
def size_estimates(spark, d):
    est, act = _estimates(spark, d)
    return build.estimation_error(est, act).withColumn("error", F.round("error", 6))


@query(f"{_EST}, m as (select avg(error) as mean, stddev_pop(error) as sd from er) select round(first(mean), 6) as mean, round(first(sd), 6) as sd, round(avg((abs(error - mean) <= sd)::INT), 6) as within_1, round(avg((abs(error - mean) <= 2 * sd)::INT), 6) as within_2, round(avg((abs(error - mean) <= 3 * sd)::INT), 6) as within_3 from er, m")
def sigma_shares(spark, d):
    est, act = _estimates(spark, d)
    return build.sigma_shares(build.estimation_error(est, act))


@query(f"{_POST}, sz as (select block_id, count(*)::BIGINT as size from post group by block_id), c as (select *, (sum(size) over (order by size desc, block_id rows unbounded preceding)) - size < 0.5 * sum(size) over () as large from sz) select * from c where large")
def large_blocks(spark, d):
    sizes = _postings(spark, d).groupBy("block_id").agg(F.count(F.lit(1)).alias("size"))
    return sizes.withColumn("large", build.top_share("size", 0.5)).filter("large")


def _flush_table(spark, d, k: int, chunks: int = 120):
    """Postings by chunk of the documents and block: a fixed number of chunks, whatever the collection."""
    top = (_docs(spark, d).agg(F.max("doc_id")).first()[0] or 0) + 1
    p = _postings(spark, d, k)
    per = p.groupBy(F.floor(F.col("doc_id") * chunks / top).alias("chunk"), "block_id").agg(F.count(F.lit(1)).alias("n")).toPandas()
    return per.pivot_table(index="chunk", columns="block_id", values="n", fill_value=0).to_numpy(float)


def _flushes(spark, d, k: int) -> list[dict]:
    from .operators.layout import simulate_flush

    m = _flush_table(spark, d, k)
    size = m.sum(0)
    order, rows = np.argsort(-size), []
    for share, wait in ((0.3, 0.9), (0.5, 0.7), (0.5, 0.9), (0.7, 0.9)):
        large = np.zeros(len(size), bool)
        large[order[: int(np.searchsorted(np.cumsum(size[order]), share * size.sum())) + 1]] = True
        a, b = simulate_flush(m, m.sum() / 20), simulate_flush(m, m.sum() / 20, large, wait)
        rows.append({"k": k, "large_share": share, "wait": wait, "f": round(b.f, 4), "seeks_full": a.seeks, "seeks_partial": b.seeks, "flushed": b.flushed})
    return rows


@query()
def partial_flush(spark, d):
    """Seeks with and without partial flushing, memory a twentieth of all postings."""
    return _rows(spark, _flushes(spark, d, K))


@query()
def w10_partial_flush(spark, d):
    """The same over numbers of blocks."""
    return _rows(spark, [r for k in (200, 500, 1000) for r in _flushes(spark, d, k)])


@query()
def space_propagation(spark, d):
    """Slots estimated from sampled documents, with a fifth of slack, four runs written, borders shifted as sizes show."""
    import numpy as np

    from .operators.layout import grow

    est, _ = _estimates(spark, d)
    runs = _run_sizes(spark, d).toPandas().pivot_table(index="run_id", columns="block_id", values="postings", fill_value=0)
    slot = est.toPandas().set_index("block_id")["slot"].reindex(runs.columns).fillna(1).to_numpy(float)
    s = grow(1.2 * slot, runs.to_numpy(float), watch_from=0.45)
    return _rows(spark, [{"blocks": len(slot), "allocated": float(s.size.sum()), "used": float(s.used.sum()), "over": int((s.used > s.size + 1e-6).sum()), "failures": s.failures, "moved": s.moved, "splits": s.splits, "disjoint": bool(np.all(s.end[:-1] <= s.start[1:] + 1e-6))}])


@query("select 'merge' as kind, (51200.0 + 5 * 20480) / 50 as transfer_s, 400 * 0.005 as seek_s union all select 'merge, copied', (51200.0 + 3 * 20480) / 50, 400 * 0.005 union all select 'in place', (51200.0 + 20480) / 50, 2000 * 20 * 0.005")
def disk_cost_model(spark, d):
    rows = [("merge", formulas.disk_cost("merge", 51200, 20480, 50, 0.005, 1024)), ("merge, copied", formulas.disk_cost("merge", 51200, 20480, 50, 0.005, 1024, in_situ=False)), ("in place", formulas.disk_cost("inplace", 51200, 20480, 50, 0.005, 1024, 2000))]
    return spark.createDataFrame([(k, c["transfer_s"], c["seek_s"]) for k, c in rows], "kind string, transfer_s double, seek_s double").select("kind", F.col("transfer_s").cast("decimal(12,4)").cast("double").alias("transfer_s"), "seek_s")


ORACLES["disk_cost_model"] = "select kind, transfer_s::DOUBLE as transfer_s, seek_s::DOUBLE as seek_s from (" + ORACLES["disk_cost_model"] + ")"


@query("select m, f, t, round((2 - t) / 2 * (1 + floor(t / f)) / (1 + floor(t / f) / m), 6) as gain, round((m + f * m) / (2 * (1 + f * m)), 6) as bound from (values (11.0::DOUBLE, 0.1::DOUBLE, 0.5::DOUBLE), (5, 0.2, 0.7), (5, 0.3, 0.7)) v(m, f, t)")
def flush_gain(spark, d):
    return _rows(spark, [{"m": m, "f": f, "t": t, "gain": round(formulas.flush_gain(m, f, t), 6), "bound": round(formulas.flush_gain_bound(m, f), 6)} for m, f, t in ((11.0, 0.1, 0.5), (5.0, 0.2, 0.7), (5.0, 0.3, 0.7))])


@query()
def failure_bound(spark, d):
    return _rows(spark, [{"r": r, "sigma": s, "bound": formulas.propagation_failure(200, r, s, s), "plain": formulas.propagation_failure(200, r, s, s, False)} for r in (0.2, 0.3) for s in (0.05, 0.075, 0.1)])


@query("select size::BIGINT as size_mb, a as random_ms, b as equidistant_ms from (values (100, 1.5::DOUBLE, 0.8::DOUBLE), (1000, 5.2, 4.7), (10000, 11.1, 5.6), (100000, 14.5, 6.2)) v(size, a, b)")
def seek_model(spark, d):
    return _rows(spark, [{"size_mb": s, "random_ms": formulas.seek_ms(s), "equidistant_ms": formulas.seek_ms(s, 1)} for s in formulas.SEEK_MS])


_BUILT: dict[tuple, build.BlockIndex] = {}


def _build(spark, d, extra=None, k=K, **spec) -> build.BlockIndex:
    docs = table(spark, d, "documents").select("doc_id", "text", "n_chars")
    return build.build(docs, scratch_path(spark, "index"), BuildSpec(k=k, passages=500, **spec), extra)


def _index(spark, d, faceted: bool = False, **spec) -> build.BlockIndex:
    """One index of a folder's documents for all queries of a session."""
    key = (spark.sparkContext.applicationId, d, faceted, *sorted(spec.items()))
    if key not in _BUILT:
        extra = None
        if faceted:
            docs = table(spark, d, "documents").join(table(spark, d, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality")), "doc_id", "left")
            extra = search.facet_words(docs, ["lang", "source", "quality"])
        _BUILT[key] = _build(spark, d, extra, **spec)
    return _BUILT[key]


_INDEXED = f"{_VOCAB} select {_h60('word')} as word_id, cf as n, first as first from (select word, count(*) as cf, min(doc_id * 1048576 + pos) as first from occ group by word)"


def _indexed(ix: build.BlockIndex) -> DataFrame:
    return ix.postings().groupBy("word_id").agg(F.count(F.lit(1)).alias("n"), F.min(packed()).alias("first"))


@query(_INDEXED)
def build_inplace(spark, d):
    return _indexed(_build(spark, d))


@query(_INDEXED)
def build_merge(spark, d):
    return _indexed(_build(spark, d, mode="merge"))


@query(_INDEXED)
def build_by_block(spark, d):
    """Postings move to their block group before they are coded."""
    return _indexed(_build(spark, d, layout="by_block", memory=100_000))


@query(_INDEXED)
def build_grouped(spark, d):
    """Small runs whose documents and positions wait in variable-byte groups and are coded again at the flush."""
    return _indexed(_build(spark, d, grouped=True, memory=20_000))


@query(_INDEXED)
def build_two_pass(spark, d):
    """Boundaries from a full pass, then the build."""
    return _indexed(_build(spark, d, boundaries="full"))


@query(f"{_CUM}, {_bounds(K)} select * from b")
def build_two_pass_boundaries(spark, d):
    return _index(spark, d, boundaries="full").boundaries


# ---- the paged store ----------------------------------------------------------------

POLICIES = {
    "slack": StorePolicy("slack", "relocate", 2.0, 1000),
    "propagated": StorePolicy("propagate", "relocate", 1.3),
    "relocated": StorePolicy("slack", "relocate", 0.9, 1 << 30),
    "split": StorePolicy("slack", "split", 0.95),
    "file_per_block": StorePolicy("file_per_block"),
}
_STORES: dict[tuple, SlotStore] = {}


def _store(spark, d, name: str) -> SlotStore:
    key = (spark.sparkContext.applicationId, d, name)
    if key not in _STORES:
        ix = _index(spark, d)
        sized = (*key[:2], "bytes")
        if sized not in _STORES:
            _STORES[sized] = store.estimated_bytes(_docs(spark, d), ix.boundaries, BuildSpec(k=K), 0.2, len(ix.lows))
        _STORES[key] = store.build_store(ix.segments, scratch_path(spark, "store"), _STORES[sized], POLICIES[name])
    return _STORES[key]


def _stored(s: SlotStore) -> DataFrame:
    return build.decode(s.segments()).groupBy("word_id").agg(F.count(F.lit(1)).alias("n"), F.min(packed()).alias("first"))


@query(_INDEXED)
def store_slack(spark, d):
    """Slots twice the estimate."""
    return _stored(_store(spark, d, "slack"))


@query(_INDEXED)
def store_inplace(spark, d):
    """Reserved slots whose borders move as sizes show."""
    return _stored(_store(spark, d, "propagated"))


@query(_INDEXED)
def store_relocated(spark, d):
    """Slots too small: blocks move to the end of the file."""
    return _stored(_store(spark, d, "relocated"))


@query(_INDEXED)
def store_split(spark, d):
    """Slots too small: what is left of a block goes to another's slot."""
    return _stored(_store(spark, d, "split"))


@query(_INDEXED)
def store_file_per_block(spark, d):
    return _stored(_store(spark, d, "file_per_block"))


@query(_INDEXED)
def store_after_updates(spark, d):
    """A store of half the documents, in slots twice their size, with the rest written in two generations."""
    ix = build.BlockIndex(spark, _updated(spark, d))
    size = sum((F.length(x) for x in ("docs", "freqs", "gaps", "ranks")), F.size("codebook") * 8)
    have = np.zeros(len(ix.lows))
    for r in ix.segments.filter("batch = 0").groupBy("block_id").agg(F.sum(size).alias("n")).collect():
        have[r["block_id"]] = r["n"]
    s = store.build_store(ix.segments.filter("batch = 0"), scratch_path(spark, "store"), have, StorePolicy("slack", "relocate", 2.0, 1000))
    for batch in (1, 2):
        s = s.append(ix.segments.filter(F.col("batch") == batch))
    return _stored(s)


@query()
def store_report(spark, d):
    """Measured space and work of each way of overflow."""
    return _rows(spark, [{"policy": n, **store.report(_store(spark, d, n))} for n in POLICIES])


@query()
def peak_space(spark, d):
    """Bytes of coded segments on disk at the worst moment, over those at the end, by way of building.

    merge: runs stay until the merged copy is whole; both are measured as files.  In place: the store's file at its longest."""
    ix = _index(spark, d)
    runs_, merged = scratch_path(spark, "runs"), scratch_path(spark, "merged")
    ix.segments.select(*build.COLUMNS).sortWithinPartitions("run_id").write.option("compression", "none").parquet(runs_)
    spark.read.schema(build.SEGMENT).parquet(runs_).repartitionByRange("block_group", "block_id").sortWithinPartitions("block_id", "run_id").write.option("compression", "none").parquet(merged)
    jvm = spark._jvm
    def size(at):
        p = jvm.org.apache.hadoop.fs.Path(at)
        return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()
    a, b = size(runs_), size(merged)
    rep = store.report(_store(spark, d, "propagated"))
    return _rows(spark, [{"mode": "merge", "peak": a + b, "final": b, "ratio": round((a + b) / b, 4)}, {"mode": "inplace", "peak": rep["peak"], "final": rep["used"], "ratio": rep["peak_ratio"]}])


@query()
def touch_shares(spark, d):
    """Shares of postings touched on disk once, again by sampling and again by relocation."""
    docs, spec = table(spark, d, "documents").select("doc_id", "text", "n_chars"), BuildSpec(k=K, passages=500)
    sampled = splitters.passage_sample(docs, spec.k, formulas.plan_sample(1e10, spec.k, spec.slack), spec.passages, spec.keep, spec.seed).count()
    return workloads.touch_shares(_index(spark, d), sampled, store.report(_store(spark, d, "propagated"))["relocated_share"])


# ---- stored lists, updated in four ways -------------------------------------------------


_LISTED = _OCC + ", l as (select word, doc_id, count(*) as tf from occ group by all) select word, count(*) as docs, sum(tf)::BIGINT as cf, sum(doc_id * tf)::BIGINT as digest from l group by word"
_LEDGERS: dict[tuple, list[dict]] = {}


def _listed(spark, d, strategy: str) -> DataFrame:
    """Half the documents, then the rest in three updates; geometric starts from a seventh, with levels of ratio 2."""
    base, steps = (1 / 7, 6) if strategy == "geometric" else (0.5, 3)
    docs = materialise(measures.steps_of(_docs(spark, d), base, steps), "steps")
    ix = ListIndex(spark, scratch_path(spark, "lists"), strategy, threshold=100, ratio=2)
    _LEDGERS[(d, strategy)] = [{"strategy": strategy, "step": k, **{c: int(v) for c, v in ix.update(docs.filter(F.col("step") == k).select("doc_id", "text")).items()}} for k in range(steps + 1)]
    return ix.load().lists().groupBy("word").agg(F.count(F.lit(1)).alias("docs"), F.sum("tf").alias("cf"), F.sum(F.col("doc_id") * F.col("tf")).alias("digest"))


@query(_LISTED)
def lists_remerge(spark, d):
    return _listed(spark, d, "remerge")


@query(_LISTED)
def lists_inplace(spark, d):
    return _listed(spark, d, "inplace")


@query(_LISTED)
def lists_hybrid(spark, d):
    return _listed(spark, d, "hybrid")


@query(_LISTED)
def lists_geometric(spark, d):
    return _listed(spark, d, "geometric")


@query()
def lists_ledgers(spark, d):
    """Postings read and written and seeks of each update of the stored lists."""
    for s in STRATEGIES:
        if (d, s) not in _LEDGERS:
            _listed(spark, d, s)
    return _rows(spark, [r for s in STRATEGIES for r in _LEDGERS[(d, s)]])


# ---- experiments --------------------------------------------------------------------------


_SPLITS = f"{_CUM}, a as (select r::DOUBLE as rate, s::INTEGER as seed from (values (0.006), (0.012), (0.12)) x(r), range(20) y(s)), smp as (select rate, seed, word, count(*) as cf from occ, a where ('0x' || substr(md5(seed || '/' || doc_id || '/' || pos), 1, 15))::BIGINT % 1000000 < round(rate * 1000000) group by all), run as (select *, (sum(cf) over (partition by rate, seed order by word))::BIGINT as rcum, (sum(cf) over (partition by rate, seed))::BIGINT // 64 as sz from smp), cuts as (select rate, seed, word from run where sz = 0 or least(rcum // greatest(sz, 1), 63) > least((rcum - cf) // greatest(sz, 1), 63)), ends as (select distinct rate, seed, 0::BIGINT as before from smp union all select rate, seed, cum - cf from cuts join cum using (word) where cum - cf > 0), sz as (select rate, seed, coalesce(lead(before) over (partition by rate, seed order by before), (select max(n) from cum)) - before as size from ends), i as (select max(n) / 64.0::DOUBLE as ideal from cum) select rate, seed, count(*) as blocks, round(100 * sqrt(avg(pow(size - ideal, 2))) / first(ideal), 4) as deviation_pct, round(max(size) / first(ideal), 4) as max_ratio, count(*) filter (where size > 1.5 * ideal) as over from sz, i group by rate, seed"


@query(_SPLITS)
def w03_random_splits(spark, d):
    return workloads.random_splits(spark, d)


@query()
def w03_passage_splits(spark, d):
    return workloads.passage_splits(spark, d, rates=(0.006, 0.012, 0.12), seeds=5)


@query(f"{_POST}, tc as (select doc_id, len(w)::BIGINT as n from w0), cumd as (select doc_id, ((sum(n) over (order by doc_id)) - n)::BIGINT as before from tc), m as (select unnest([10000, 20000, 50000, 100000])::BIGINT as memory), seg as (select memory, before // memory as run, block_id, count(*) as n from post join cumd using (doc_id), m group by all) select memory, count(distinct run) as runs, count(*) as seeks, sum(n)::BIGINT as postings from seg group by memory")
def w13_memory_sweep(spark, d):
    return workloads.memory_sweep(spark, d)


def _dev_sql(name: str, occ: str) -> str:
    n_docs = f"(select count(*) from {name})"
    cum = f"with {occ}, v as (select word, count(*)::BIGINT as cf from occ group by word), c as (select cf, (sum(cf) over (order by word))::BIGINT as cum, (sum(cf) over ())::BIGINT as n from v), k as (select rule, case when rule = 0 then greatest(1, round_even(max(n) * 5 / {n_docs}, 0)) else rule end::BIGINT as k, max(n) as n from c, (values (64), (200), (2000), (0)) r(rule) group by rule)"
    return f"(select * from ({cum}, s as (select rule, k, k.n, sum(cf)::BIGINT as size from c, k group by rule, k, k.n, ((cum - cf) * k) // k.n) select '{name}' as collection, rule, k, count(*) as blocks, round(100 * sqrt(avg(pow(size - n::DOUBLE / k, 2))) / (first(n)::DOUBLE / k), 6) as deviation_pct, round(max(size) / (first(n)::DOUBLE / k), 6) as max_ratio from s group by rule, k))"


@query("select * from " + " union all select * from ".join([_dev_sql("documents", _OCC), _dev_sql("pages", _occ("pages", "page_id", _STRIP)), _dev_sql("conversations", _occ("conversations", "conv_id * 1000 + turn"))]))
def w01_deviations(spark, d):
    return workloads.deviations(spark, d)


def _miss_sql(sets: int) -> str:
    def misses(lst: str, order: str) -> str:
        return f"(select count(*) from (select *, lag(l, 2) over (partition by l % {sets} order by o) as q from (select l, o from (select {lst} as l, {order} as o, lag({lst}) over (partition by ({lst}) % {sets} order by {order}) as p from tr) where p is null or p <> l)) where q is null or q <> l)"
    group = "list_id // 15"
    return f"select {sets} as sets, (select count(*) from tr) as accesses, {misses('list_id', 'seq')} as one_level, {misses(group, 'seq')} as group_level, {misses('list_id', f'({group}) * 1125899906842624 + seq')} as block_level"


@query(_POST + ", tr as (select doc_id * 1048576 + pos as seq, block_id as list_id from post) " + " union all ".join(_miss_sql(s) for s in (4, 16, 64)))
def w04_miss_sweep(spark, d):
    return workloads.miss_sweep(spark, _postings(spark, d), K)


def _bits_sql(k: int) -> str:
    return f"(with {_CUM}, {_bounds(k)}, vb as (select v.word, b.block_id, {_h60('v.word')} as word_id from vocab v asof join b on v.word >= b.lo), post as (select vb.block_id, o.doc_id, o.pos, vb.word_id from occ o join vb on o.word = vb.word), cnt as (select block_id, word_id, count(*)::BIGINT as n, max(doc_id * 1048576 + pos) as last from post group by all){_REFINED}, e as ({_EXACT}), t as ({_MTF}) select {k}::BIGINT as k, (select sum(n) from e)::BIGINT as n, (select sum(n * {_GAMMA.format('rank')}) from e)::BIGINT as exact_bits, (select sum(n * {_GAMMA.format('rank')}) from t)::BIGINT as mtf_bits, (select sum(n * {_GAMMA.format('rank')}) from refined)::BIGINT as refined_bits)"


@query(" select * from " + " union all select * from ".join(_bits_sql(k) for k in (64, 200, 1000)))
def w07_bits_by_k(spark, d):
    return workloads.bits_by_k(spark, d)


def _workload(name: str):
    def f(spark, d):
        return workloads.run(name, spark, d)

    f.__name__ = f"{name}_timed"
    f.__doc__ = workloads.RUNNERS[name].__doc__
    return query()(f)


for _name in ("w02", "w05", "w06", "w11", "w12", "w13", "w14"):
    _workload(_name)


# ---- maintenance ------------------------------------------------------------------


_STEP = "case when doc_id / (select max(doc_id) + 1 from documents) < 0.5 then 0 else least(5, floor((doc_id / (select max(doc_id) + 1 from documents) - 0.5) / ((1 - 0.5) / 5))::INTEGER + 1) end"
_PERWORD = f"{_OCC}, per as (select word as key, ({_STEP})::INTEGER as step, count(*)::BIGINT as n from occ group by all)"
_PERBLOCK = f"{_POST}, per as (select block_id as key, ({_STEP})::INTEGER as step, count(*)::BIGINT as n from post group by all)"
_BEFORE = ", r as (select *, coalesce(sum(n) over (partition by key order by step rows between unbounded preceding and 1 preceding), 0)::BIGINT as before from per)"
_SLOT = ", s as (select *, case when before = 0 then 0 when before = 1 then 1 else 1::BIGINT << length(bin(before - 1)) end as slot from r), t as (select *, before > 0 and before + n > slot as move from s)"


def _per_word(spark, d) -> DataFrame:
    docs = measures.steps_of(_docs(spark, d))
    occ = docs.select("step", F.explode(words(F.col("text"))).alias("key"))
    return materialise(occ.groupBy("key", "step").agg(F.count(F.lit(1)).alias("n")), "per_word")


def _per_block(spark, d) -> DataFrame:
    _, b = _full(spark, d)
    w = _per_word(spark, d)
    return splitters.assign_by_search(w, b, "key").groupBy(F.col("block_id").alias("key"), "step").agg(F.sum("n").alias("n"))


@query(f"{_PERWORD}, a as (select step, sum(n)::BIGINT as added from per group by step), b as (select *, coalesce(sum(added) over (order by step rows between unbounded preceding and 1 preceding), 0)::BIGINT as before from a) select step, before + added as read, before + added as written, 2::BIGINT as seeks from b where step > 0")
def update_remerge(spark, d):
    return maintain.remerge(_per_word(spark, d))


@query(f"{_PERWORD}{_BEFORE}{_SLOT} select step, sum(case when move then before else 0 end)::BIGINT as read, sum(n + case when move then before else 0 end)::BIGINT as written, sum(case when move then 2 else 1 end)::BIGINT as seeks from t where step > 0 group by step")
def update_inplace_lists(spark, d):
    return maintain.in_place_lists(_per_word(spark, d))


@query(f"{_PERWORD}{_BEFORE}{_SLOT}, u as (select step, sum(case when before >= 100 and move then before else 0 end) as lr, sum(case when before >= 100 then n + case when move then before else 0 end else 0 end) as lw, sum(case when before >= 100 then case when move then 2 else 1 end else 0 end) as sk from t where step > 0 group by step), st as (select distinct step from per), tot as (select st.step, p.key, sum(p.n) as total, sum(case when p.step < st.step then p.n else 0 end) as was from st join per p on p.step <= st.step group by all), sh as (select step, sum(total) filter (where was < 100)::BIGINT as short from tot group by step) select u.step, (lr + short)::BIGINT as read, (lw + short)::BIGINT as written, (sk + 2)::BIGINT as seeks from u join sh using (step)")
def update_hybrid(spark, d):
    return maintain.hybrid(_per_word(spark, d), 100)


@query()
def update_geometric(spark, d):
    added = [r["n"] for r in _per_word(spark, d).groupBy("step").agg(F.sum("n").alias("n")).orderBy("step").collect()]
    return _rows(spark, maintain.geometric(added))


@query(f"{_PERBLOCK}{_BEFORE}, z as (select *, ceil(2.0 * first(n) over (partition by key order by step)) as slot from r) select step, 0::BIGINT as read, sum(n)::BIGINT as written, count(*) as seeks, count(*) filter (where before + n > slot and before <= slot) as newly_full, count(*) filter (where before + n > slot and before <= slot) >= 10 as rebuild from z where step > 0 group by step")
def update_block_inplace(spark, d):
    return maintain.block_in_place(_per_block(spark, d))


@query(f"{_PERBLOCK}, g as (select step, sum(n) over (partition by key order by step rows unbounded preceding) as now, first(n) over (partition by key order by step) as base from per) select step, round(avg(100 * (now - base) / base), 4) as mean_pct, round(stddev_pop(100 * (now - base) / base), 4) as sd_pct, count(*) filter (where now > 2 * base) as over from g where step > 0 group by step")
def growth_stats(spark, d):
    per = _per_block(spark, d)
    return measures.growth(per.select(F.col("key").alias("block_id"), "step", F.col("n").alias("size")))


@query("select mem::BIGINT as memory_mb, round(10240.0 / mem * (mem + 2 * 20480.0) / 50, 4) as remerge_s, round(10240.0 / 50, 4) as append_s, round(10240.0 / mem * 5000 * 0.005, 4) as seek_s from (values (256), (512), (1024)) v(mem)")
def update_cost_model(spark, d):
    rows = []
    for m in (256, 512, 1024):
        c = formulas.update_cost(20480, m, 0.5, 5000, 50, 0.005)
        rows.append({"memory_mb": m, **{k: round(c[k], 4) for k in ("remerge_s", "append_s", "seek_s")}})
    return _rows(spark, rows)


@query("select c, floor(ln(c + 1) / ln(1.5) + 1e-12)::BIGINT as rebuilds, floor(c * 20480 / 512)::BIGINT as remerges from (values (0.25::DOUBLE), (0.5), (1.0), (2.0)) v(c)")
def rebuild_count(spark, d):
    return _rows(spark, [{"c": c, "rebuilds": formulas.rebuild_count(c), "remerges": formulas.remerge_count(c, 20480, 512)} for c in (0.25, 0.5, 1.0, 2.0)])


@query(f"{_CUM}, {_bounds(K)} select * from b")
def boundaries_rebuild(spark, d):
    """Boundaries from merged word counts of two parts, without a pass over text."""
    occ = _occs(spark, d)
    parts = [vocabulary.frequencies(occ.filter(F.pmod("doc_id", F.lit(2)) == k)) for k in (0, 1)]
    return splitters.from_counts(vocabulary.merge_fragments(parts), K)


@query(_INDEXED)
def index_after_updates(spark, d):
    """An index of the first half, the rest appended in two batches, one of them delivered twice, then rebuilt."""
    docs = measures.steps_of(_docs(spark, d), 0.5, 2)
    docs = materialise(docs, "steps")
    spec = BuildSpec(k=K, passages=500)
    path = scratch_path(spark, "index")
    build.build(docs.filter("step = 0"), path, spec)
    for s in (1, 2, 2):
        maintain.append_batch(spark, path, docs.filter(F.col("step") == s).select("doc_id", "text"), s, spec)
    return _indexed(maintain.rebuild(spark, path, scratch_path(spark, "index"), spec))


@query(_INDEXED)
def rebuild_when_due(spark, d):
    """Appends until growth by half makes a rebuild due: the folder in use changes, the postings do not."""
    docs = materialise(measures.steps_of(_docs(spark, d), 0.5, 2), "steps")
    spec, at = BuildSpec(k=K_SMALL, passages=500), scratch_path(spark, "index")
    build.build(docs.filter("step = 0").select("doc_id", "text"), at, spec)
    for s in (1, 2):
        at = maintain.append_or_rebuild(spark, at, scratch_path(spark, "index"), docs.filter(F.col("step") == s).select("doc_id", "text"), s, spec)
    return _indexed(build.BlockIndex(spark, at))


@query(f"{_EST5}, m as (select avg(error) as mean, stddev_pop(error) as sd from er) select round(first(mean), 6) as mean, round(first(sd), 6) as sd, round(avg((abs(error - mean) <= sd)::INT), 6) as within_1, round(avg((abs(error - mean) <= 2 * sd)::INT), 6) as within_2, round(avg((abs(error - mean) <= 3 * sd)::INT), 6) as within_3 from er, m")
def w20_error_at_5_percent(spark, d):
    """Shares of estimation errors within one, two and three standard deviations, from 5 % of the documents."""
    p = materialise(_postings(spark, d), "postings")
    s = p.filter(keep_share(0.05, 7, F.col("doc_id")))
    est = build.estimated_slots(s.groupBy("block_id").agg(F.count(F.lit(1)).alias("postings")), p.count() / max(1, s.count()))
    return build.sigma_shares(build.estimation_error(est, p.groupBy("block_id").agg(F.count(F.lit(1)).alias("used"))))


_UPDATED: dict[tuple, str] = {}


def _updated(spark, d) -> str:
    """A folder with an index of half the documents and the rest appended in two batches, one of them delivered twice."""
    key = (spark.sparkContext.applicationId, d)
    if key not in _UPDATED:
        docs = materialise(measures.steps_of(_docs(spark, d), 0.5, 2), "steps")
        spec, at = BuildSpec(k=K, passages=500), scratch_path(spark, "index")
        build.build(docs.filter("step = 0").select("doc_id", "text"), at, spec)
        for s in (1, 2, 2):
            maintain.append_batch(spark, at, docs.filter(F.col("step") == s).select("doc_id", "text"), s, spec)
        _UPDATED[key] = at
    return _UPDATED[key]


_PREFIX = _OCC + " select word, doc_id, count(*) as tf from occ where word like 'thing%' group by all"
_TOP = _VOCAB + ", t as (select word, doc_id, count(*) as tf from occ where word in ('license', 'thing') group by all), s as (select doc_id, round(sum(tf * ln(1 + (select count(*) from documents)::DOUBLE / df)), 6) as score from t join vocab using (word) group by doc_id) select doc_id, score, (row_number() over (order by score desc, doc_id))::INTEGER as place from s order by place limit 10"


@query(_PREFIX)
def prefix_after_append(spark, d):
    return search.prefix_query(build.BlockIndex(spark, _updated(spark, d)), "thing")


@query(_TOP)
def top_hits_after_append(spark, d):
    ix = build.BlockIndex(spark, _updated(spark, d))
    return search.top_hits(ix, ["license", "thing"], ix.n_docs(), 10)


@query(_VOCAB + f" select word, {_h60('word')} as word_id, cf, df from vocab")
def vocabulary_after_append(spark, d):
    return build.BlockIndex(spark, _updated(spark, d)).vocabulary


def _with_recent(spark, d) -> build.BlockIndex:
    """Half the documents stored, all of them in memory: those that are stored count once."""
    docs = materialise(measures.steps_of(_docs(spark, d), 0.5, 1), "steps")
    key = (spark.sparkContext.applicationId, d, "half")
    if key not in _UPDATED:
        _UPDATED[key] = scratch_path(spark, "index")
        build.build(docs.filter("step = 0").select("doc_id", "text"), _UPDATED[key], BuildSpec(k=K, passages=500))
    return build.BlockIndex(spark, _UPDATED[key], recent=docs.select("doc_id", "text"))


@query(_PREFIX)
def recent_query(spark, d):
    """Documents not yet written are found at once, new words included."""
    return search.prefix_query(_with_recent(spark, d), "thing")


@query(_TOP)
def recent_top_hits(spark, d):
    ix = _with_recent(spark, d)
    return search.top_hits(ix, ["license", "thing"], ix.n_docs(), 10)


def _sharded(spark, d) -> build.ManyIndexes:
    key = (spark.sparkContext.applicationId, d, "shards")
    if key not in _UPDATED:
        docs = _docs(spark, d)
        paths = [scratch_path(spark, "shard") for _ in range(3)]
        for k, at in enumerate(paths):
            build.build(docs.filter(F.pmod("doc_id", F.lit(3)) == k), at, BuildSpec(k=K_SMALL, passages=200))
        _UPDATED[key] = paths
    return build.ManyIndexes([build.BlockIndex(spark, at) for at in _UPDATED[key]])


@query(_PREFIX)
def shards_prefix_query(spark, d):
    """Three indexes over shares of the documents, with boundaries of their own, asked as one."""
    return search.prefix_query(_sharded(spark, d), "thing")


@query(_TOP)
def shards_top_hits(spark, d):
    ix = _sharded(spark, d)
    return search.top_hits(ix, ["license", "thing"], ix.n_docs(), 10)


# ---- search ---------------------------------------------------------------------------


@query(_OCC + " select doc_id, count(*) as tf from occ where word = 'thing' group by doc_id")
def word_query(spark, d):
    return search.word_query(_index(spark, d), "thing")


@query(_OCC + " select word, doc_id, count(*) as tf from occ where word like 'thing%' group by all")
def prefix_query(spark, d):
    return search.prefix_query(_index(spark, d), "thing")


@query(_OCC + " select doc_id from occ where word = 'the' intersect select doc_id from occ where word like 'ing%' intersect select doc_id from occ where word = 'of'")
def and_query(spark, d):
    return search.and_query(_index(spark, d), [["the"], ["ing*"], ["of"]])


@query(_OCC + " select distinct doc_id from occ where word = 'license' or word like 'thingo%'")
def or_query(spark, d):
    return search.or_query(_index(spark, d), ["license", "thingo*"])


@query(_OCC + " select word, count(distinct doc_id) as docs from occ where word like 'th%' and doc_id in (select doc_id from occ where word = 'and') group by word order by docs desc, word limit 10")
def autocomplete(spark, d):
    return search.autocomplete(_index(spark, d), ["and"], "th", 10)


def _faceted(spark, d) -> build.BlockIndex:
    return _index(spark, d, faceted=True)


_FACETS = _OCC + ", h as (select distinct doc_id from occ where word = 'and'), l as (select doc_id, max(quality) as quality from labels group by doc_id), f as (select doc_id, unnest(['lang', 'source', 'quality']) as field, unnest([lower(lang), lower(source), l.quality::VARCHAR]) as value from documents left join l using (doc_id)), c as (select field, value, count(distinct doc_id) as docs from f where value is not null and doc_id in (select doc_id from h) group by all)"


@query(_FACETS + " select *, (row_number() over (partition by field order by docs desc, value))::INTEGER as place from c qualify place <= 4")
def facets(spark, d):
    return search.facets(_faceted(spark, d), ["and"], ["lang", "source", "quality"], 4)


@query("select lang, source, count(*) as docs, sum(n_chars)::BIGINT as chars from documents group by cube (lang, source)")
def facets_cube(spark, d):
    return table(spark, d, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars"))


@query(_OCC + " select doc_id from occ where word in ('thing', 'things', 'ding') intersect select doc_id from occ where word in ('license', 'the', 'und')")
def expand_query(spark, d):
    return search.expand_query(_index(spark, d), [["thing", "things", "ding"], ["license", "the", "und"]])


#: Words whose edits DuckDB counts as we do.
_ASCII = "^[a-z0-9]+$"


@query(_VOCAB + " select word, cf, levenshtein(word, 'thing')::INTEGER as distance from vocab where regexp_full_match(word, '[a-z0-9]+') and length(word) between 4 and 6 and levenshtein(word, 'thing') <= 1")
def fuzzy_words(spark, d):
    """The part SQL can check: DuckDB counts edits in bytes, so its words are ASCII."""
    return search.similar_words(_vocab(spark, d).filter(F.col("word").rlike(_ASCII)), "thing", 1)


@query()
def fuzzy_words_all(spark, d):
    return search.similar_words(_vocab(spark, d), "thing", 1)


@query(_OCC + " select distinct doc_id from occ where regexp_full_match(word, '[a-z0-9]+') and levenshtein(word, 'license') <= 2")
def fuzzy_query(spark, d):
    """The part SQL can check."""
    return search.fuzzy_query(_index(spark, d), "license", among=F.col("word").rlike(_ASCII))


@query()
def fuzzy_query_all(spark, d):
    return search.fuzzy_query(_index(spark, d), "license")


@query(f"{_OCC}, bq as (select distinct unnest({_W.format('text')}) as query from benchmark), q as (select query from bq where regexp_full_match(query, '[a-z0-9]+') and length(query) between 5 and 8 order by md5(query) limit 20), v as (select distinct word from occ where regexp_full_match(word, '[a-z0-9]+')) select query, word from q, v where abs(length(query) - length(word)) <= 1 and levenshtein(query, word) <= 1")
def fuzzy_join(spark, d):
    """Many queries at once, by shared deletions: the part SQL can check."""
    q = table(spark, d, "benchmark").select(F.explode(words(F.col("text"))).alias("query")).distinct().filter(F.col("query").rlike("^[a-z0-9]{5,8}$")).orderBy(F.md5("query")).limit(20)
    v = _vocab(spark, d).select("word").filter(F.col("word").rlike("^[a-z0-9]+$"))
    return search.similar_words_join(v, q, 1)


@query()
def fuzzy_join_all(spark, d):
    """Every benchmark word against the whole vocabulary, words of all scripts and lengths."""
    q = table(spark, d, "benchmark").select(F.explode(words(F.col("text"))).alias("query")).distinct()
    return search.similar_words_join(_vocab(spark, d).select("word"), q, 1)


@query("select p_partkey as row_id from part where lower(p_type) like 'promo%' intersect select p_partkey from part where p_size::BIGINT = 5")
def select_query(spark, d):
    rel = search.relation_words(table(spark, d, "part"), "p_partkey", ["p_type", "p_size"])
    return search.select_rows(rel, ["p_type:promo*", "p_size:5"])


@query("select o_orderkey as left_id, c_custkey as right_id from orders join customer on o_custkey = c_custkey")
def join_query(spark, d):
    left = search.relation_words(table(spark, d, "orders"), "o_orderkey", ["o_custkey"])
    right = search.relation_words(table(spark, d, "customer"), "c_custkey", ["c_custkey"])
    return search.join_rows(left, "o_custkey", right, "c_custkey")


@query("select 'o' || o_orderkey as o, 'c' || c_custkey as c, 'n' || n_nationkey as n from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey where n_regionkey = 1")
def graph_pattern(spark, d):
    """Orders of customers who live in a nation of region 1, as a pattern over triples."""
    t = lambda name, s, p, o, a, b: table(spark, d, name).select(F.concat(F.lit(a), F.col(s)).alias("s"), F.lit(p).alias("p"), F.concat(F.lit(b), F.col(o)).alias("o"))
    triples = t("nation", "n_nationkey", "in", "n_regionkey", "n", "r").unionByName(t("customer", "c_custkey", "lives", "c_nationkey", "c", "n")).unionByName(t("orders", "o_orderkey", "by", "o_custkey", "o", "c"))
    return search.match_patterns(triples, [("?n", "in", "r1"), ("?c", "lives", "?n"), ("?o", "by", "?c")]).select("o", "c", "n")


@query(_OCC + " select a.doc_id, a.pos from occ a join occ b on a.doc_id = b.doc_id and b.pos = a.pos + 1 join occ c on c.doc_id = a.doc_id and c.pos = a.pos + 2 where a.word = 'the' and b.word = 'apache' and c.word = 'license'")
def phrase_query(spark, d):
    return search.phrase_query(_index(spark, d), "the apache license")


@query(_OCC + " select distinct a.doc_id from occ a join occ b on a.doc_id = b.doc_id and abs(a.pos - b.pos) <= 5 and a.pos <> b.pos where a.word = 'thing' and b.word = 'and'")
def near_query(spark, d):
    return search.near_query(_index(spark, d), "thing", "and", 5)


@query(_VOCAB + ", t as (select word, doc_id, count(*) as tf from occ where word in ('license', 'thing') group by all), s as (select doc_id, round(sum(tf * ln(1 + (select count(*) from documents)::DOUBLE / df)), 6) as score from t join vocab using (word) group by doc_id) select doc_id, score, (row_number() over (order by score desc, doc_id))::INTEGER as place from s order by place limit 10")
def top_hits(spark, d):
    return search.top_hits(_index(spark, d), ["license", "thing"], _docs(spark, d).count(), 10)


@query(r"p as (select doc_id, w, list_position(w, 'license') as a from (select doc_id, " + _W.format("text") + r" as w from documents)) select doc_id, array_to_string(w[greatest(1, a - 3) : a + 3], ' ') as snippet from p where a > 0")
def snippet(spark, d):
    return search.snippet(_docs(spark, d), "license", 3)


@query(_OCC + " select doc_id from w0 where list_contains(w, 'thing')")
def scan_query(spark, d):
    return inverted.scan(_docs(spark, d).select("doc_id", words(F.col("text")).alias("w")), "thing")


@query(f"{_SIZES}, q as (select unnest(['thing', 'th*', 'license', 'zu']) as term), p as (select term, rtrim(term, '*') as lo, case when term like '%*' then rtrim(term, '*') || chr(1114111) else term end as hi from q), m as (select term, block_id from p, b where (b.hi is null or b.hi > p.lo) and b.lo <= p.hi), s as (select term, count(*) as blocks, coalesce(sum(size), 0)::BIGINT as scanned from m left join sizes using (block_id) group by term), l as (select term, coalesce(sum(cf), 0)::BIGINT as list_postings from p left join vocab on word = lo or (term like '%*' and starts_with(word, lo)) group by term) select term, blocks, scanned, list_postings from s join l using (term)")
def query_cost(spark, d):
    """Postings read to answer a term against the postings of its own lists, with full-pass boundaries."""
    return search.query_cost(_index(spark, d, boundaries="full"), ["thing", "th*", "license", "zu"])


# ---- feeds -----------------------------------------------------------------------------


_EV = r"e as (select event_id, ts, user_id, len(" + _W.format("event_type || ' ' || coalesce(props, '')") + r")::BIGINT as words from events)"


@query(_EV + " select time_bucket(INTERVAL 1 HOUR, ts) as start, count(*) as events, sum(words)::BIGINT as words from e group by 1")
def events_tumbling(spark, d):
    return updates.tumbling(table(spark, d, "events"))


@query(_EV + ", x as (select time_bucket(INTERVAL 15 MINUTE, ts) - to_minutes(15 * unnest(range(0, 4))::INTEGER) as start, words from e) select start, count(*) as events, sum(words)::BIGINT as words from x group by 1")
def events_sliding(spark, d):
    return updates.sliding(table(spark, d, "events"))


@query(_EV + ", g as (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < INTERVAL 30 MINUTE then 0 else 1 end as new from e), s as (select *, sum(new) over (partition by user_id order by ts, event_id) as k from g) select user_id, min(ts) as start, count(*) as events, sum(words)::BIGINT as words from s group by user_id, k")
def events_session(spark, d):
    return updates.sessions(table(spark, d, "events"))


@query(f"{_VOCAB} select {_h60('word')} as word_id, cf as n from vocab")
def stream_index_update(spark, d):
    """An index of half the documents, the rest fed as files through a stream."""
    docs = materialise(measures.steps_of(table(spark, d, "documents"), 0.5, 3), "steps")
    spec, path, feed = BuildSpec(k=K_SMALL, passages=500), scratch_path(spark, "index"), scratch_path(spark, "feed")
    build.build(docs.filter("step = 0").select("doc_id", "text"), path, spec)
    docs.filter("step > 0").drop("step").repartition(3, "doc_id").write.parquet(feed)
    q = updates.start_updates(spark, feed, path, scratch_path(spark, "progress"), spec)
    q.awaitTermination()
    return build.BlockIndex(spark, path).postings().groupBy("word_id").agg(F.count(F.lit(1)).alias("n"))
