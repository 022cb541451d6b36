import numpy as np
import pytest

from blockdex.functions.text import occurrences
from blockdex.operators import build, measures, ranks, search, splitters, vocabulary
from blockdex.scratch import path

GOLDEN = [(3, 1, 7), (3, 4, 122), (3, 5, 5), (5, 2, 113), (5, 5, 7), (5, 9, 24), (5, 11, 7), (5, 15, 122), (6, 7, 88), (6, 8, 93), (6, 12, 7), (6, 15, 113), (8, 7, 122), (8, 12, 5), (8, 15, 93)]


def test_golden_block_ranks(spark):
    p = spark.createDataFrame([(0, d, o, w) for d, o, w in GOLDEN], "block_id int, doc_id bigint, pos int, word_id bigint")
    exact = {r.word_id: r["rank"] for r in ranks.by_frequency(p).collect()}
    last = {r.word_id: r["rank"] for r in ranks.by_last_use(p).collect()}
    assert exact == {7: 1, 122: 2, 5: 3, 93: 4, 113: 5, 24: 6, 88: 7}
    assert last == {93: 1, 5: 2, 122: 3, 113: 4, 7: 5, 88: 6, 24: 7}


def test_segment_round_trip():
    d, p, w = (np.array(x) for x in zip(*GOLDEN))
    back = build.decode_run(build.encode_run(0, d, p, w))
    assert [x.tolist() for x in back] == [d.tolist(), p.tolist(), w.tolist()]


@pytest.mark.parametrize("texts, k", [(["", None], 3), (["same same same"], 5), (["a b c d e f", "Über über a-b"], 100), (["one two"], 1)])
def test_boundaries_of_degenerate_collections(spark, texts, k):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    occ = occurrences(docs)
    b = splitters.from_counts(vocabulary.frequencies(occ), k)
    rows = b.orderBy("block_id").collect()
    assert rows[0]["lo"] == "" and rows[-1]["hi"] is None
    assert all(x["hi"] == y["lo"] for x, y in zip(rows, rows[1:]))
    assert splitters.assign_by_search(occ, b).filter("block_id is null or block_id < 0").count() == 0


def test_lookups_agree_beyond_the_splitters(spark):
    b = spark.createDataFrame([(0, "", "m"), (1, "m", "mz"), (2, "mz", None)], "block_id int, lo string, hi string")
    w = spark.createDataFrame([(x,) for x in ("0", "a", "m", "ma", "mz", "zz", "été")], "word string")
    want = {"0": 0, "a": 0, "m": 1, "ma": 1, "mz": 2, "zz": 2, "été": 2}
    for how in (splitters.assign_by_search, splitters.assign_by_gram, splitters.assign_as_of):
        assert {r.word: r.block_id for r in how(w, b).collect()} == want


def test_index_and_queries_on_a_small_collection(spark):
    docs = spark.createDataFrame([(1, "The quick fox"), (2, "the lazy dog, the fox"), (3, ""), (4, None), (5, "quack")], "doc_id bigint, text string")
    ix = build.build(docs, path(spark, "t"), build.BuildSpec(k=3, memory=4))
    want = {(1, "the"), (2, "the")}
    assert {(r.doc_id, "the") for r in search.word_query(ix, "the").collect()} == want
    assert {(r.word, r.doc_id) for r in search.prefix_query(ix, "qu").collect()} == {("quick", 1), ("quack", 5)}
    assert [r.doc_id for r in search.and_query(ix, [["the"], ["laz*", "quick"], ["fox"]]).orderBy("doc_id").collect()] == [1, 2]
    assert [(r.word, r.docs) for r in search.autocomplete(ix, ["the"], "f").collect()] == [("fox", 2)]
    assert [(r.doc_id, r.pos) for r in search.phrase_query(ix, "the fox").collect()] == [(2, 4)]
    assert search.and_query(ix, [["absent"]]).count() == 0


def test_sampling_keeps_the_bound(spark, sf):
    """Larger samples bring block sizes nearer to the full pass's."""
    from blockdex.sources.collections import collection

    occ = occurrences(collection(spark, sf))
    v = vocabulary.frequencies(occ)
    dev = []
    for share in (0.02, 0.5):
        b = splitters.from_sample(splitters.random_sample(occ, share), 64)
        dev.append(measures.deviation(measures.block_sizes(splitters.assign_by_search(v, b)), 64, without_heavy=True).first()["deviation_pct"])
    assert dev[1] < dev[0]


def test_an_index_exported_as_one_file_reads_back(spark):
    from blockdex.sources import single_file

    docs = spark.createDataFrame([(d, " ".join(f"w{(d * 7 + j * j) % 50}" for j in range(d % 9))) for d in range(60)], "doc_id bigint, text string")
    ix = build.build(docs, path(spark, "t"), build.BuildSpec(k=5, memory=50))
    at = path(spark, "single")
    assert single_file.export_single_file(ix, at) == spark.read.format("binaryFile").load(at).first()["length"]
    columns = ["block_id", "run_id", "doc_id", "pos", "word_id"]
    rows = lambda df: sorted(map(tuple, df.select(*columns).collect()))
    assert rows(single_file.postings_of_file(spark, at)) == rows(build.decode(ix.segments))
    with pytest.raises(ValueError):
        single_file.export_single_file(ix, at + "-2", limit=10)
    with pytest.raises(Exception, match="exist"):
        single_file.export_single_file(ix, at)


def _edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_error_tolerant_search_of_all_scripts_and_lengths(spark, tmp_path):
    from blockdex.queries import QUERIES

    texts = ["thing thíng thïng tħíng étude", "licénse licensé license lîcênse ding", "über uber a à ab verantwortung verantwörtung", "naïve naive größe grösse ΩΩ Ω"]
    asked = ["uber thing a Ω", "naïve verantwortung größe etude"] + [f"query{k} quéry{k}" for k in range(30)]
    spark.createDataFrame([(k, t, "x", "s", len(t)) for k, t in enumerate(texts + asked[2:])], "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(list(enumerate(asked)), "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = [t.lower().split() for t in texts + asked[2:]]
    vocab = {w for t in docs for w in t}
    got = lambda name: {tuple(r) for r in QUERIES[name](spark, str(tmp_path)).collect()}
    assert {(w, d) for w, _, d in got("fuzzy_words_all")} == {(w, _edits(w, "thing")) for w in vocab if _edits(w, "thing") <= 1}
    assert got("fuzzy_query_all") == {(k,) for k, t in enumerate(docs) if any(_edits(w, "license") <= 2 for w in t)}
    queries = {w for t in asked for w in t.lower().split()}
    assert got("fuzzy_join_all") == {(q, w) for q in queries for w in vocab if _edits(q, w) <= 1}
    assert "thíng" not in {r[0] for r in got("fuzzy_words")} and "thíng" in {r[0] for r in got("fuzzy_words_all")}


def test_adaptive_ranks_are_those_of_the_list(spark):
    """Every use against a list that is kept by hand, whatever the stretches."""
    rows = [(b, d, o, (d * 7 + o * o + b) % 11) for b in (0, 3) for d in range(30) for o in range(1, 6)]
    p = spark.createDataFrame(rows, "block_id int, doc_id bigint, pos int, word_id bigint")
    want = {}
    for b in (0, 3):
        front = []
        for _, d, o, w in sorted(r for r in rows if r[0] == b):
            want[(b, d, o)] = front.index(w) + 1 if w in front else len(front) + 1
            front = [w] + [x for x in front if x != w]
    for width in (1, 4, 1000):
        assert {(r.block_id, r.doc_id, r.pos): r["rank"] for r in ranks.adaptive(p, width).collect()} == want


def test_a_crash_before_the_commit_leaves_no_trace(spark):
    from blockdex.operators import maintain

    at, spec = path(spark, "t"), build.BuildSpec(k=3, memory=5)
    docs = lambda rows: spark.createDataFrame(rows, "doc_id bigint, text string")
    build.build(docs([(1, "the quick fox"), (2, "the dog")]), at, spec)
    more = docs([(3, "the the fox newword"), (2, "known already")])
    maintain.append_batch(spark, at, more, 1, spec)
    jvm = spark._jvm
    commit = jvm.org.apache.hadoop.fs.Path(f"{at}/commits/batch=1")
    commit.getFileSystem(spark._jsc.hadoopConfiguration()).delete(commit, True)
    ix = build.BlockIndex(spark, at)
    assert {(r.word, r.cf, r.df) for r in ix.vocabulary.collect()} == {("the", 2, 2), ("quick", 1, 1), ("fox", 1, 1), ("dog", 1, 1)}
    assert search.word_query(ix, "newword").count() == 0
    for _ in range(2):
        maintain.append_batch(spark, at, more, 1, spec)
    ix = build.BlockIndex(spark, at)
    assert {(r.word, r.cf, r.df) for r in ix.vocabulary.collect()} == {("the", 4, 3), ("quick", 1, 1), ("fox", 2, 2), ("dog", 1, 1), ("newword", 1, 1)}
    assert {(r.doc_id, r.tf) for r in search.prefix_query(ix, "the").collect()} == {(1, 1), (2, 1), (3, 2)}
    ix = build.BlockIndex(spark, at, recent=docs([(3, "not seen again"), (4, "brandnew fox")]))
    assert [r.doc_id for r in search.word_query(ix, "brandnew").collect()] == [4] and search.word_query(ix, "again").count() == 0


@pytest.mark.parametrize("texts", [[], [""], [None]])
def test_an_index_of_nothing(spark, texts):
    ix = build.build(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), path(spark, "t"), build.BuildSpec(k=3))
    assert ix.postings().count() == 0 and ix.vocabulary.count() == 0 and search.word_query(ix, "a").count() == 0


@pytest.mark.parametrize("overflow, on_failure, reserve", [("slack", "relocate", 0.4), ("slack", "split", 0.5), ("propagate", "relocate", 1.1), ("propagate", "split", 0.8), ("file_per_block", "split", 1.0)])
def test_layouts_never_overlap(overflow, on_failure, reserve):
    from blockdex.operators.store import Layout, StorePolicy

    r = np.random.default_rng(4)
    true = r.integers(50, 500, 40)
    lay = Layout.reserve(true * r.normal(1, 0.1, 40), StorePolicy(overflow, on_failure, reserve, 1000))
    written = np.zeros(40, np.int64)
    for part in range(8):
        sizes = r.poisson(true / 8)
        lay.write(part, sizes, (part + 1) / 8)
        lay.check()
        written += sizes
    got = np.zeros(40, np.int64)
    for p in lay.pieces:
        got[p[4]] += p[3]
    assert (got == written).all()


def test_blocks_coded_at_once_are_those_coded_alone(monkeypatch):
    """Every column of every block, with repeated positions, unused blocks, a long word and small strides;
    thousands of small blocks are coded in a few calls."""
    r = np.random.default_rng(3)
    names = [f"w{x}é" for x in r.permutation(3000)] + ["z" * 70, "a"]
    lows = ["", *sorted(f"w{x}é" for x in range(0, 3000, 2)), "zzzz"]
    doc = np.sort(r.integers(-5, 40, 9000))
    pos = np.concatenate([np.sort(r.integers(1, 300, n)) for n in np.unique(doc, return_counts=True)[1]])
    num = np.concatenate([r.permutation(len(names)), r.integers(0, len(names), 9000 - len(names))])
    df = np.array([len(set(doc[num == i])) for i in range(len(names))])
    block = np.array([build.splitters.bisect_right(lows, w) - 1 for w in names])
    ids = np.array([build.portable_id(w) for w in names])
    want = []
    for b in sorted(set(block)):
        at = np.flatnonzero(block[num] == b)
        mine = sorted((names[i], int((num == i).sum()), int(df[i])) for i in np.flatnonzero(block == b))
        want.append(build.encode_run(int(b), doc[at], pos[at], ids[num[at]]) | {"block_group": b // 7, "run_id": 9, "words": [x[0] for x in mine], "cfs": [x[1] for x in mine], "dfs": [x[2] for x in mine]})
    calls, real = [], build.gamma_encode_cut
    monkeypatch.setattr(build, "gamma_encode_cut", lambda *a: calls.append(1) or real(*a))
    for at_once in (1 << 18, 500):
        monkeypatch.setattr(build, "CODED_POSTINGS", at_once)
        monkeypatch.setattr("blockdex.functions.codes.LAID_BITS", 8 * at_once)
        calls.clear()
        got = build.segment_rows(doc, pos, num, names, df, lows, 7, 9)
        assert got.to_pylist() == [{n: w[n] for n in got.schema.names} for w in want]
        assert len(calls) <= 4 * (2 + 9000 // at_once * 2)
    assert build.segment_rows(*(np.zeros(0, np.int64) for _ in range(3)), [], np.zeros(0, np.int64), lows, 7, 9).num_rows == 0
