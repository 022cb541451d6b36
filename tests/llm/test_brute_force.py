"""Registered queries without SQL against plain Python, on the smallest tables."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from blockdex.llm import packing, pii, quality, warc
from blockdex.llm.common import table
from blockdex.llm.queries import QUERIES

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def texts(spark, sf):
    return {r.doc_id: r.text or "" for r in table(spark, sf, "documents").select("doc_id", "text").collect()}


def _base(text):
    """The contract's patterns, as they stand."""
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)] if "@" in text else []
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = [int(c) for c in m[0] if c in "0123456789"]
        if 16 <= len(d) <= 19 and sum(x if k % 2 == 0 else sum(divmod(2 * x, 10)) for k, x in enumerate(reversed(d))) % 10 == 0:
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= sum(c in "0123456789" for c in m[0]) <= 15]
    return out


def test_op2_base_spans(spark, sf, texts):
    got = QUERIES["op2_pii"](spark, sf).collect()
    assert Counter(r.doc_id for r in got) == Counter(list(texts))
    for r in got:
        base = _base(texts[r.doc_id])
        count = Counter(k for k, _, _ in base)
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(count[k] for k in pii.KINDS)
        said = ",".join(f"{k}:{a}:{b}" for k, a, b in base)
        assert r.base_sha256 == hashlib.sha256(said.encode()).hexdigest()
        spans = set(r.spans.split(",")) - {""}
        assert set(said.split(",")) - {""} <= spans and len(spans) == len(base) + r.n_added


def test_op2_sample_is_of_whole_texts_and_of_bounded_size(spark):
    late = "plain words " * 2000 + "write to late.person@mail.example.org now"
    docs = spark.createDataFrame([(k, late) for k in range(50)] + [(99, None), (100, "")], "doc_id bigint, text string")
    assert ("email" in str(pii.neighbourhoods(late, pii.base_spans(late)))) and isinstance(pii.train(docs, sample_texts=5), pii.Tagger)


def test_network_precision_and_recall_on_held_out_sentences():
    tagger = pii.fit(pii.synthetic())
    held = pii.synthetic(300, seed=78)
    found = pii.network_spans([t for t, _ in held], tagger)
    want = {(k, s) for k, (_, spans) in enumerate(held) for s in spans if s[2] < pii.WINDOW}
    hit = {(k, s) for k, spans in enumerate(found) for s in spans if s[2] < pii.WINDOW}
    assert len(want & hit) > 0.6 * len(want) and len(want & hit) > 0.85 * len(hit)
    # of the forms that the rules miss, some are found
    off = {(k, s) for k, s in want if s not in _base(held[k][0])}
    assert len(off & hit) > 0.3 * len(off) > 0


def test_op7_scores(spark, sf, texts):
    labels = defaultdict(list)
    for r in table(spark, sf, "labels").collect():
        if r.quality in (0, 1):
            labels[r.doc_id].append(r.quality)
    held = {k: zlib.crc32(str(k).encode()) % 5 == 0 for k in texts}
    x = {k: np.array(quality.features_of(t.encode())) for k, t in texts.items()}
    y = {k: max(v) for k, v in labels.items() if k in texts and not held[k]}
    d = len(quality.FEATURES)
    n, total, square = np.zeros(2), np.zeros((2, d)), np.zeros((2, d, d))
    for k, c in y.items():
        n[c] += 1
        total[c] += x[k]
        square[c] += np.outer(x[k], x[k])
    model = quality.discriminant(n, total, square)
    got = {r.doc_id: r for r in QUERIES["op7_quality"](spark, sf).collect()}
    assert set(got) == set(texts)
    for k, r in got.items():
        assert r.held_out == held[k] and r.predicted == (r.score >= 0.3)
        assert r.score == pytest.approx(float(model.score(x[k])[0]), abs=1e-3)


def test_op9_takes_what_the_method_takes(spark, sf):
    rows = [(r.doc_id, r.source, len(WORD.findall(r.text or ""))) for r in table(spark, sf, "documents").collect()]
    sources = sorted({s for _, s, _ in rows if s is not None}) + [None] * any(s is None for _, s, _ in rows)
    size = {s: sum(n for _, t, n in rows if t == s) for s in sources}
    weight = {s: 1 + k % 3 for k, s in enumerate(sources)}
    capped, words = set(), sum(size.values())
    while True:
        left = words - sum(3 * size[s] for s in capped)
        target = {s: 3.0 * size[s] if s in capped else left * weight[s] / sum(weight[t] for t in sources if t not in capped) for s in sources}
        over = {s for s in sources if s not in capped and target[s] > 3 * size[s]}
        if not over:
            break
        capped |= over
    want = {}
    for s in sources:
        own = [(i, n) for i, t, n in rows if t == s]
        whole = math.floor(target[s] / max(1, size[s]))
        need = target[s] - whole * size[s]
        rest, sure, part = sorted((n for _, n in own if n), reverse=True), None, need
        while rest and part / sum(n * n**0.5 for n in rest) * rest[0] ** 0.5 >= 1:
            sure, same = rest[0], rest.count(rest[0])
            part -= sure * same
            rest = rest[same:]
        ratio = part / sum(n * n**0.5 for n in rest) if rest else 0.0

        def rank(i, n):
            u = (int(hashlib.md5(f"42:{i}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
            if sure is not None and n >= sure:
                return (0, u)
            p = max(1e-12, min(1 - 2.0**-20, ratio * n**0.5))
            return (1, u / (1 - u) / (p / (1 - p)))

        order = sorted((rank(i, n), i, n) for i, n in own if n)
        sums = np.cumsum([0] + [n for _, _, n in order])
        best = int(np.abs(sums - need).argmin()) if need > 0 else 0
        for k, (_, i, n) in enumerate(order):
            want[i] = (whole + (k < best)) * n
    got = {r.doc_id: r for r in QUERIES["op9_mix"](spark, sf).collect()}
    for i, s, n in rows:
        assert got[i].size == n and got[i].source_size == size[s] and got[i].target == pytest.approx(target[s])
        assert got[i].taken == want.get(i, 0)


def test_op10_needs_few_more_bins_than_any_packing(spark):
    r = np.random.default_rng(3)
    for lengths in (r.integers(1, 2049, 6000), r.integers(600, 900, 3000), np.full(500, 1025)):
        items = spark.createDataFrame([(k, int(n)) for k, n in enumerate(lengths)], "key bigint, length bigint")
        out = packing.pack(items, group_pieces=500).collect()
        assert sorted((x.key, x.length) for x in out) == [(k, int(n)) for k, n in enumerate(lengths)]
        fills = defaultdict(list)
        for x in out:
            fills[x.sequence_id].append((x.offset, x.length))
        for own in fills.values():
            at = 0
            for o, n in sorted(own):
                assert o == at
                at += n
            assert at <= 2048
        # exchanging documents never needs more bins than partitions packed each for itself
        n = -(-len(lengths) // 500)
        dealt = defaultdict(list)
        for x in items.selectExpr("length", f"pmod(xxhash64(key, 0), {n}) as g").collect():
            dealt[x.g].append(x.length)
        alone = sum(len(packing.best_fit_decreasing(np.array(own))[2]) for own in dealt.values())
        assert packing.lower_bound(np.bincount(lengths, minlength=2049)) <= len(fills) <= alone


def test_archives_of_odd_pages(spark):
    rows = [(None, "http://a.example/", "x"), (5, "http://a.example/", "x"), (5, None, None), (5, None, None), (7, "http://b.example/", "long " * 50_000), (None, None, "only nulls"), (None, None, "only nulls")]
    pages = spark.createDataFrame([(*r, "clash", 1) for r in rows], "page_id bigint, url string, html string, digest string, offset int")
    records, path = warc.archive(pages)
    warc.build_index(records, path + "-index", block_lines=2)
    got = warc.through_index(records, path + "-index").collect()
    assert Counter((r.page_id, r.payload_bytes) for r in got) == Counter((i, len((h or "").encode())) for i, _, h in rows)
    assert {(r.page_id, r.record_type, r.refers_to) for r in got if r.payload_bytes == 1} == {(None, "revisit", 5), (5, "response", None)}
    assert {r.record_type for r in got if r.payload_bytes == 10} == {"response"}
    none, path = warc.archive(pages.limit(0))
    warc.build_index(none, path + "-index")
    assert warc.through_index(none, path + "-index").count() == 0


def test_an_index_that_loses_a_line_is_an_error(spark):
    rows = [(k, f"http://h{k}.example/", f"text {k}") for k in range(9)]
    records, path = warc.archive(spark.createDataFrame(rows, "page_id bigint, url string, html string"))
    warc.build_index(records.filter("page_id <> 4"), path + "-index", block_lines=2)
    with pytest.raises(Exception, match="differ"):
        warc.through_index(records, path + "-index").collect()


def test_warc_rows_come_from_byte_ranges(spark, sf, tmp_path, monkeypatch):
    """op6 looks every URL up in its index and reads the ranges: a scan's own columns never reach the result, a lost or wrong line is an error."""
    from pyspark.sql import functions as F

    scan = warc.read_archives
    pages = [(1, "http://a.org/x", "same"), (2, "http://a.org/x", "same"), (3, "http://b.org/\x01y", "other\r\n\r\né"), (None, None, None), (5, "http://[bad", "same"), (5, "http://a.org/x", "")]
    spark.createDataFrame(pages, "page_id bigint, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    monkeypatch.setattr(warc, "read_archives", lambda *a: scan(*a).withColumn("record_type", F.lit("scanned")))
    got = sorted(((r.page_id, r.payload_bytes, r.record_type, r.refers_to) for r in QUERIES["op6_warc"](spark, str(tmp_path)).collect()), key=str)
    # of the two empty payloads the one with an id is the response
    assert got == sorted([(1, 4, "response", None), (2, 4, "revisit", 1), (5, 4, "revisit", 1), (3, 11, "response", None), (5, 0, "response", None), (None, 0, "revisit", 5)], key=str)
    for bad in (lambda d: d.filter("page_id <> 2 or page_id is null"), lambda d: d.withColumn("offset", F.col("offset") + F.when(F.col("page_id") == 3, 1).otherwise(0)), lambda d: d.withColumn("page_id", F.when(F.col("page_id") == 3, 4).otherwise(F.col("page_id")))):
        monkeypatch.setattr(warc, "read_archives", lambda *a, bad=bad: bad(scan(*a)))
        with pytest.raises(Exception, match="capture index"):
            QUERIES["op6_warc"](spark, str(tmp_path)).collect()
    monkeypatch.setattr(warc, "read_archives", scan)
    monkeypatch.setattr(warc, "DRIVER_BLOCKS", 2)
    records, path = warc.archive(spark.read.parquet(str(tmp_path / "pages.parquet")))
    warc.build_index(records, path + "-small", block_lines=1)
    assert warc.captures_of(spark.read.parquet(str(tmp_path / "pages.parquet")), path + "-small").distinct().count() == len(pages)
