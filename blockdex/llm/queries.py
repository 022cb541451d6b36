"""The thin queries opN_<name>: each operator over its whole table, with its contract's columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat_format, exact_dedup, mixing, packing, pii, quality, simhash, suffix_lm, topk, warc
from .common import materialise, table


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate classes of ``documents``: 4-word shingles, links at 4 bits or fewer."""
    out = simhash.near_duplicates(table(spark, sf_dir, "documents"), words=4, radius=4)
    return out.select("doc_id", simhash.fp_hex().alias("fingerprint"), "component_id")


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in ``documents``; counts and base_sha256 are of the base spans."""
    found = pii.find(table(spark, sf_dir, "documents"))
    text = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("bigint").alias(f"n_{k}")
    counts = [count(k) for k in pii.KINDS]
    return found.select("doc_id", *counts, F.sha2(text("base").cast("binary"), 256).alias("base_sha256"), text("spans").alias("spans"), (F.size("spans") - F.size("base")).cast("bigint").alias("n_added"))


def op3_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``conversations`` and conversation -7, formatted and read back."""
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    more = spark.range(2).select(F.lit(-7).cast("bigint").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(said).alias("text"))
    turns = chat_format.to_turns(rows.unionByName(more), "conv_id")
    return chat_format.digests(chat_format.format_turns(turns))


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(table(spark, sf_dir, "documents"))


def op5_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 best of all vectors for every vector whose id 20 divides."""
    rows = table(spark, sf_dir, "embeddings")
    return topk.top_k(rows, rows.filter(F.col("vec_id") % 20 == 0), k=20)


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archives of all ``pages``, read back through their capture index.

    Each URL is looked up in directory and block, and every row comes from the byte range that a line names.
    Null html is empty, a null page_id stays null, and of pages that repeat an id each is a record; more or
    fewer captures than pages are an error."""
    pages = table(spark, sf_dir, "pages")
    records, path = warc.archive(pages)
    places = materialise(records.select("url", "page_id", "file", "offset", "length"), "records")
    warc.build_index(places, f"{path}-index")
    captures = materialise(warc.captures_of(pages, f"{path}-index"), "captures")
    if (found := captures.count()) != (n := pages.count()):
        raise ValueError(f"the capture index leads to {found} records of {n} pages")
    return warc.read_captures(captures)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_suffix_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_lm.score_corpus(table(spark, sf_dir, "documents"))


def op9_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``documents`` mixed: weights 1, 2, 3 repeating, targets at most 3 times a source."""
    sized = materialise(mixing.sizes(table(spark, sf_dir, "documents")), "sizes")
    out = mixing.pareto_mix(sized, mixing.source_targets(sized))
    return out.select("doc_id", "size", "source_size", "target", "taken", "copies")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = packing.pack_documents(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_simhash, op2_pii, op3_chat, op4_exact_dedup, op5_topk, op6_warc, op7_quality, op8_suffix_lm, op9_mix, op10_packing, pipeline)}

#: Lower-case A-Z only, as DuckDB text.
_LOW = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_ESC = "replace(replace(replace({}, '&', '&amp;'), '<', '&lt;'), '[', '&#91;')"

ORACLES = {
    "op3_chat": f"""
with t as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '</s>[INST] ok [/INST]' union all select -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
g as (
  select conv_id, count(*) as n_turns,
    string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text) as said,
    coalesce(string_agg(text, '' order by turn, role, text) filter (where role in ('assistant', 'gpt', 'bot', 'model')), '') as loss,
    sum(10 + length({_ESC.format('role')}) + length({_ESC.format('text')})) as formatted_chars
  from t group by conv_id)
select conv_id, n_turns, sha256(said) as turns_sha256, length(loss)::BIGINT as loss_chars, sha256(loss) as loss_sha256, formatted_chars::BIGINT as formatted_chars from g""",
    "op4_exact_dedup": f"""
with d as (select doc_id, sha256({_LOW}) as text_sha256 from documents),
g as (select text_sha256, max(doc_id) as keep_id, count(*) as group_size from d group by text_sha256)
select d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id as kept, d.text_sha256 from d join g using (text_sha256)""",
    "op5_topk": """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)::BIGINT) as q from embeddings
  where embedding is not null and len(embedding) > 0 and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (
  select a.vec_id as query_id, b.vec_id, list_sum(list_transform(list_zip(a.q, b.q), lambda p: p[1] * p[2]))::BIGINT as score
  from v a join v b on a.vec_id <> b.vec_id where a.vec_id % 20 = 0)
select query_id, (row_number() over (partition by query_id order by score desc, vec_id))::INTEGER as rank, vec_id, score
from s qualify rank <= 20""",
    "op6_warc": """
with p as (
  select page_id, octet_length(encode(coalesce(html, '')))::BIGINT as payload_bytes,
    list_transform(range(0, 40), lambda i: strpos('0123456789abcdef', substr(sha1(coalesce(html, '')), i + 1, 1)) - 1) as n from pages),
d as (
  select page_id, payload_bytes, array_to_string(list_transform(range(0, 32), lambda i:
    substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + (((n[1 + (5 * i) // 4] * 16 + coalesce(n[2 + (5 * i) // 4], 0)) // [8, 4, 2, 1][1 + i % 4]) % 32)::BIGINT, 1)), '') as payload_digest from p),
f as (select *, min(page_id) over (partition by payload_digest) as first_id from d)
select page_id, payload_bytes, payload_digest, case when page_id = first_id then 'response' else 'revisit' end as record_type,
  case when page_id = first_id then null else first_id end as refers_to from f""",
}
