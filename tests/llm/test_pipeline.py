"""Each stage of the pipeline on odd rows, against brute force."""

import zlib
from collections import Counter

import numpy as np
import pytest

import corpus_pipeline as p
from blockdex.llm import mixing, packing, similar

#: Clashing names beside the documents' own columns.
EXTRA = "keep_id string, text_sha256 string, copies int, _score double, _th int, size int, Label int"


@pytest.fixture(scope="module")
def docs(spark):
    long = "far from all else " * 3000
    base = " ".join(f"w{k % 97}x{k}" for k in range(80))
    texts = [(1, None, "a"), (2, "", "a"), (3, "one two three four five six", "a"), (4, "ONE two three four five six", None), (5, long, "b"), (6, long, "b"), (7, base, "b"), (8, base + " and more", None), (9, " \t\n", "a"), (9, " \t\n", "a"), (10, "é ü ñ", "a"), (10, "quite another text", "b"), (11, base, "b"), (11, base, "b"), (None, "no id here", "c"), (None, "no id here", "c")]
    return spark.createDataFrame([(*t, "k", "s", 2, 0.5, 7, 3, 1) for t in texts], f"doc_id bigint, text string, source string, {EXTRA}")


def rows(df):
    return Counter((r.doc_id, r.text) for r in df.select("doc_id", "text").collect())


def low(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


def test_exact_stage(spark, docs, sf):
    out = p.drop_exact(spark, docs, sf)
    assert out.columns == docs.columns
    best = {}
    for r in docs.collect():
        key = low(r.text)
        best[key] = max(best.get(key, -1), -1 if r.doc_id is None else r.doc_id)
    got = rows(out)
    assert sum(got.values()) == len(best)
    assert {low(t): -1 if i is None else i for i, t in got} == best


def test_near_stage(spark, docs, sf):
    out = p.drop_near(spark, docs, sf)
    assert out.columns == docs.columns
    all_rows = [(r.doc_id, r.text) for r in docs.collect()]
    sets = [set(similar.shingle_set((t or "").encode()).tolist()) for _, t in all_rows]
    low_of = list(range(len(all_rows)))
    for _ in all_rows:
        for i, u in enumerate(sets):
            for j, v in enumerate(sets):
                if len(u & v) >= 0.8 * len(u | v):
                    low_of[i] = low_of[j] = min(low_of[i], low_of[j])
    want = []
    for c in set(low_of):
        own = [all_rows[i] for i in range(len(all_rows)) if low_of[i] == c]
        want.append(min((r[0] for r in own if r[0] is not None), default=None))
    got = rows(out)
    assert sorted(got.values()) == [1] * len(want) and Counter(i for i, _ in got) == Counter(want)


def test_quality_stage_keeps_rows_as_they_are(spark, docs, sf):
    out = p.keep_quality(spark, docs, sf)
    assert out.columns == docs.columns and not rows(out) - rows(docs)


def test_mix_stage_takes_each_row_as_the_mix_says(spark, docs, sf):
    out = p.mix_sources(spark, docs, sf)
    assert out.columns == docs.columns
    sized = mixing.sizes(docs)
    want = Counter()
    for r in mixing.pareto_mix(sized, mixing.source_targets(sized)).collect():
        want[(r.doc_id, r.source, r.size)] += r.copies
    got = Counter((r.doc_id, r.source, len((r.text or "").split())) for r in out.select("doc_id", "source", "text").collect())
    assert got == +want


@pytest.mark.parametrize("stage", [f for _, f in p.STAGES])
def test_empty_table(spark, docs, sf, stage):
    assert stage(spark, docs.limit(0), sf).count() == 0


def test_packed_pieces_are_those_of_the_library(spark, docs):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(packing.default_vocabulary())
    want = Counter()
    for r in docs.collect():
        ids = lib.encode(r.text or "", add_special_tokens=False).ids + [0]
        first = len(ids) % 2048 or 2048
        cuts = [0, *range(first, len(ids) + 1, 2048)] if len(ids) > 2048 else [0, len(ids)]
        for k, (a, b) in enumerate(zip(cuts, cuts[1:])):
            want[(r.doc_id, k, a, b - a, zlib.crc32(np.asarray(ids[a:b], "<u4").tobytes()))] += 1
    got = packing.pack_documents(docs).collect()
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == want


def test_certain_documents_are_taken_and_the_rest_is_scaled(spark):
    rows_ = [(k, "s", 10) for k in range(400)] + [(1000, "s", 3000), (1001, "s", 2500)]
    sized = spark.createDataFrame(rows_, "doc_id bigint, source string, size bigint")
    t = mixing.source_targets(sized, total=6000.0)
    out = {r.doc_id: r for r in mixing.pareto_mix(sized, t).collect()}
    assert out[1000].copies == out[1001].copies == 1
    assert abs(sum(r.taken for r in out.values()) - 6000) <= 5
    plan = mixing._sampled_part(sized, t, 0.5).first()
    # by hand: both large ones are certain, the others share 6000 - 5500 words
    assert plan.sure_size == 2500 and plan.ratio == pytest.approx(500 / (400 * 10 * 10**0.5))


def test_quality_stage_holds_little_python(spark, sf, monkeypatch):
    """Training is one step of Python, and whole rows pass Python only where batches are bounded, so what the caller writes has none."""
    kind, plans = type(spark.range(0)), []
    collect = kind.collect
    monkeypatch.setattr(kind, "collect", lambda self: (plans.append(self._jdf.queryExecution().executedPlan().toString()), collect(self))[1])
    out = p.keep_quality(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf)
    steps = [x.count("MapInArrow") for x in plans]
    assert max(steps) == 1
    assert "MapInArrow" not in out._jdf.queryExecution().executedPlan().toString()
