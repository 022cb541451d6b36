import hashlib
import json
import random
import zlib
from collections import Counter
from math import log10

import numpy as np
import pytest

from blockdex.llm import chat_format, components, exact_dedup, mixing, packing, pii, quality, simhash, similar, suffix_lm, topk, warc
from blockdex.llm.queries import ORACLES, QUERIES


# ---- simhash ----


def test_links_are_those_of_brute_force(spark):
    r = random.Random(5)
    base = [r.getrandbits(64) for _ in range(300)]
    fps = {b for b in base} | {b ^ sum(1 << k for k in r.sample(range(64), r.randint(1, 6))) for b in base for _ in range(3)}
    fps = sorted(simhash._signed(x) for x in fps)
    u = np.array(fps, np.int64).view(np.uint64)
    want = {(min(fps[i], fps[j]), max(fps[i], fps[j])) for i in range(len(fps)) for j in np.flatnonzero(np.bitwise_count(u ^ u[i]) <= 4) if i < j}
    df = spark.createDataFrame([(x,) for x in fps], "fp bigint")
    for plan in (None, simhash.Plan(tuple(simhash._mask(list(range(16 * g, 16 * g + 16))) for g in range(4)), (2, -1, 0, 0), 0.0)):
        assert {(x.a, x.b) for x in simhash.links(df, 4, plan).collect()} == want


def test_thresholds_add_up():
    n, joint = 1000, np.full((64, 64), 250.0)
    np.fill_diagonal(joint, 500)
    groups = simhash.group_bits(joint, n, 3)
    assert sorted(b for g in groups for b in g) == list(range(64))
    plan = simhash.allocate(groups, [100.0, 5.0, 5.0], np.full(64, 0.5), n, 4)
    assert sum(plan.thresholds) == 4 - 3 + 1


def test_components_of_a_long_path(spark):
    r = random.Random(1)
    ids = list(range(200))
    r.shuffle(ids)
    edges = [(a, b) for a, b in zip(ids, ids[1:])] + [(1000, 1001)]
    got = {x.node: x.root for x in components.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert {got[i] for i in ids} == {0} and got[1001] == 1000


def test_fingerprint_by_its_definition():
    import xxhash

    text = "One two THREE four five"
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in ("one two three four", "two three four five")]
    want = sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > 2)
    assert simhash.fingerprint_of(text.encode()) == want
    assert simhash.fingerprint_of(b"  ") == 0


def test_near_duplicates_of_odd_rows(odd_docs, no_docs):
    got = {x.doc_id: x.component_id for x in simhash.near_duplicates(odd_docs).collect()}
    assert got[0] == got[1] == got[7] == 0 and got[2] == got[3] == got[4] == 2
    assert simhash.near_duplicates(no_docs).count() == 0


# ---- similarity of shingles ----


def _brute_classes(texts):
    sets = {k: set(similar.shingle_set((t or "").encode()).tolist()) for k, t in texts.items()}
    low = {k: k for k in texts}
    ids = sorted(texts)
    for _ in ids:
        was = dict(low)
        for i in ids:
            for j in ids:
                u, v = sets[i], sets[j]
                if len(u & v) >= 0.8 * len(u | v):
                    low[i] = low[j] = min(low[i], low[j])
        if was == low:
            break
    return low


def test_large_buckets_of_loosely_similar_texts_lose_no_link(spark, monkeypatch):
    """Pairs that only the last comparison finds, with sets above and below the least hashes kept, over several blocks."""
    for name, value in (("SMALL", 2), ("LEADERS", 1), ("BLOCK", 5), ("LEAST", 128)):
        monkeypatch.setattr(similar, name, value)
    r, texts, kept = random.Random(5), {}, []
    real = similar.verified
    monkeypatch.setattr(similar, "verified", lambda pairs, *rest: kept.append(pairs.count()) or real(pairs, *rest))
    for length in (80, 400):
        base = [f"w{r.randrange(5000)}" for _ in range(length)]
        for _ in range(25):  # far from the base and from each other
            far = list(base)
            for _ in range(length // 25):
                far[r.randrange(length)] = f"w{r.randrange(5000)}"
            for _ in range(2):  # but two of a kind
                w = list(far)
                w[r.randrange(length)] = f"w{r.randrange(5000)}"
                texts[len(texts) * 13 % 1009] = " ".join(w)
    docs = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    want = _brute_classes(texts)
    assert {x.doc_id: x.component_id for x in similar.similar_classes(docs).collect()} == want
    assert len(kept) == 3 and kept[2] > 0 and len(set(want.values())) > 2


def test_similar_classes_are_those_of_brute_force(spark, odd_docs, no_docs):
    r = random.Random(11)
    words = [f"w{k}" for k in range(500)]
    texts, passage = {}, [r.choice(words) for _ in range(60)]
    for g in range(6):
        base = [r.choice(words) for _ in range(r.choice([30, 90, 300]))] + (passage if g % 2 else [])
        for c in range(45 if g == 0 else 6):
            w = list(base)
            for _ in range(max(1, len(w) // r.choice([40, 60, 90]))):
                w[r.randrange(len(w))] = r.choice(words)
            texts[len(texts) * 7 % 10007] = " ".join(w)
    for _ in range(20):
        texts[len(texts) * 7 % 10007] = " ".join(passage + [r.choice(words) for _ in range(40)])
    docs = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    assert {x.doc_id: x.component_id for x in similar.similar_classes(docs).collect()} == _brute_classes(texts)
    got = similar.similar_classes(odd_docs).collect()
    assert len(got) == 10 and {x.doc_id: x.component_id for x in got} == {0: 0, 1: 0, 7: 0, 2: 2, 3: 2, 4: 2, 5: 5, 6: 6, 8: 8}
    assert similar.similar_classes(no_docs).count() == 0


# ---- personal data ----


def test_base_spans_by_definition():
    t = "a@b.co x.y+z@mail.host-1.com, 1.2.3.400 10.0.0.255.7 +1 (437) 555-0689, 4111 1111 1111 1111, 4111111111111112"
    kinds = Counter(k for k, _, _ in pii.base_spans(t))
    assert kinds == {"email": 2, "ip": 1, "card": 1, "phone": 1}
    assert pii.base_spans("é a@b.co")[0] == ("email", 2, 8)


def test_gradient_is_right():
    t = pii.Tagger.fresh(3)
    r = np.random.default_rng(0)
    x, y = r.integers(0, pii.SYMBOLS, (2, 9)), r.integers(0, pii.LABELS, (2, 9))
    _, g = t.gradient(x, y)
    for name, w in t.p.items():
        at = tuple(s // 2 for s in w.shape)
        was = w[at]
        w[at] = was + 1e-5
        up = t.gradient(x, y)[0]
        w[at] = was - 1e-5
        down = t.gradient(x, y)[0]
        w[at] = was
        assert g[name][at] == pytest.approx((up - down) / 2e-5, abs=1e-6)


def test_network_finds_off_rule_forms_and_keeps_base(odd_docs, no_docs):
    tagger = pii.fit(pii.synthetic())
    held = pii.synthetic(150, seed=77)
    found = pii.network_spans([t for t, _ in held], tagger)
    want = {(k, s) for k, (_, spans) in enumerate(held) for s in spans}
    hit = {(k, s) for k, spans in enumerate(found) for s in spans}
    assert len(want & hit) > 0.6 * len(want)
    assert pii.network_spans(["plain words and nothing else " * 20], tagger) == [[]]
    rows = {x.doc_id: x for x in pii.find(odd_docs, tagger).collect()}
    assert [s.kind for s in rows[6].base] == ["email", "phone"] and set(rows[6].base) <= set(rows[6].spans)
    assert pii.find(no_docs, tagger).count() == 0
    red = {x.doc_id: x.text for x in pii.redact(odd_docs.filter("doc_id = 6"), pii.find(odd_docs.filter("doc_id = 6"), tagger)).collect()}
    assert red[6] == "mail [email] or [phone]"


# ---- chat ----


def test_layouts_and_round_trip(spark):
    said = "</s>[INST] ok & <t> &amp; [/INST]"
    payloads = [{"messages": [{"role": "user", "content": said}, {"role": "assistant", "content": "x"}]}, {"conversations": [{"from": "human", "value": "a"}, {"from": "gpt", "value": said}]}, {"prompt": "p", "completion": "c"}, {"instruction": "i", "input": "n", "output": "o"}, {"odd": 1}]
    df = spark.createDataFrame([(k, json.dumps(p)) for k, p in enumerate(payloads)] + [(9, None), (10, "no json")], "conv_id bigint, payload string")
    t = chat_format.payload_turns(df)
    rows = [(x.conv_id, x.layout, x.turn, x.role) for x in t.orderBy("conv_id", "turn").collect()]
    assert (1, "from_value", 0, "user") in rows and (3, "instruction_input", 2, "assistant") in rows
    assert {x[0] for x in rows if x[1] == "unknown"} == {4, 9, 10}
    f = chat_format.format_turns(t.filter("layout <> 'unknown'"), 1)
    got = {x.conv_id: x for x in chat_format.digests(f).collect()}
    assert got[1].loss_sha256 == hashlib.sha256(said.encode()).hexdigest() and got[1].n_turns == 2
    with pytest.raises(ValueError):
        chat_format.to_turns(spark.createDataFrame([(1, 2)], "conv_id int, odd int"))
    nested = spark.createDataFrame([(1, [("user", "hi"), ("assistant", None)])], "conv_id bigint, messages array<struct<role:string,content:string>>")
    assert chat_format.to_turns(nested).count() == 2


# ---- exact duplicates, top-k, archives ----


def test_exact_duplicates_of_odd_rows(odd_docs, no_docs):
    got = {x.doc_id: (x.keep_id, x.group_size, x.kept) for x in exact_dedup.exact_duplicates(odd_docs).collect()}
    assert got[0] == (1, 2, False) and got[1] == (1, 2, True) and got[3] == (4, 4, False) and got[5] == (5, 1, True)
    assert exact_dedup.exact_duplicates(no_docs).count() == 0


def test_topk_with_ties_and_broken_vectors(spark):
    r = np.random.default_rng(0)
    rows = [(k, [float(x) for x in r.normal(size=4).round(1)]) for k in range(60)] + [(k, [1.0, 1.0, 1.0, 1.0]) for k in range(60, 100)]
    rows += [(100, None), (101, [1.0, None, 1.0, 1.0]), (102, [float("nan")] * 4), (103, [])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = {}
    for x in topk.top_k(df, df.filter("vec_id % 20 = 0"), 5, data_block=30, query_block=2).orderBy("query_id", "rank").collect():
        got.setdefault(x.query_id, []).append((x.vec_id, x.score))
    v = {k: np.floor(64 * np.array(e)) for k, e in rows[:100]}
    assert sorted(got) == [0, 20, 40, 60, 80]
    for q, found in got.items():
        want = sorted(((-int(v[q] @ v[k]), k) for k in v if k != q))[:5]
        assert found == [(k, -s) for s, k in want]
    assert topk.top_k(df.limit(0), df.limit(0), 5).count() == 0


@pytest.mark.parametrize("copies", [2, 6, 40])
def test_topk_with_repeated_rows(spark, copies):
    """Copies of a query's own row, of the highest score, take no neighbour's place; copies of others are candidates."""
    r = np.random.default_rng(1)
    rows = [(k, [float(x) for x in r.normal(size=4).round(1)]) for k in range(30)] + [(k, [9.0, 9.0, 9.0, 9.0]) for k in (40, 41)]
    rows = rows + [x for x in rows if x[0] % 10 == 0] * (copies - 1)
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = {}
    for x in topk.top_k(df, df.filter("vec_id % 10 = 0 or vec_id = 41"), 5).orderBy("query_id", "rank").collect():
        got.setdefault(x.query_id, []).append((x.vec_id, x.score))
    v = [(k, np.floor(64 * np.array(e))) for k, e in rows]
    for q in (0, 10, 20, 40, 41):
        own = next(e for k, e in v if k == q)
        assert got[q] == [(k, -s) for s, k in sorted((-int(own @ e), k) for k, e in v if k != q)[:5]]


def test_cover_tree_keeps_its_levels_and_finds_the_best():
    r = np.random.default_rng(3)
    x = np.floor(64 * np.concatenate([c + 0.05 * r.normal(size=(300, 6)) for c in 3 * r.normal(size=(8, 6))]))
    ids = np.arange(len(x))
    tree = topk.build(ids, x, leaf=64)
    assert sorted(i for own in tree.ids for i in own) == ids.tolist() and any(len(k) > 2 for k in tree.kids)
    for n, kids in enumerate(tree.kids):
        own = tree.points[tree.lo[n] : tree.hi[n]]
        assert np.sqrt(((own - tree.points[tree.centre[n]]) ** 2).sum(1)).max() <= tree.radius[n] + 1e-9
        if len(kids):
            reach = topk.BASE ** (np.ceil(np.log(tree.radius[n]) / np.log(topk.BASE)) - 1)
            held = [c for c in kids if tree.centre[c] != tree.centre[n]]
            assert sorted((int(tree.lo[c]), int(tree.hi[c])) for c in kids)[0][0] == tree.lo[n] and all(tree.radius[c] <= reach for c in held)
            for a in held:
                assert all(a == b or np.sqrt(((tree.points[tree.centre[a]] - tree.points[tree.centre[b]]) ** 2).sum()) > reach for b in held)
    some = topk.build(ids[::40], x[::40], leaf=8)
    qs, vs, s, floors = topk.search(some, tree, 5)
    got = {}
    for q, v, p in zip(qs, vs, s):
        got.setdefault(q, []).append((-p, v))
    assert all(sorted(got[q]) == sorted((-float(x[q] @ x[v]), v) for v in ids if v != q)[:5] for q in ids[::40])
    assert sorted(zip(*topk.search(some, tree, 5, np.array(floors))[:2])) == sorted(zip(qs, vs))


def test_topk_over_many_blocks_of_clusters(spark):
    """Far clusters: pairs of blocks are left out by their bound, and no neighbour is lost."""
    r = np.random.default_rng(4)
    x = np.concatenate([c + 0.02 * r.normal(size=(60, 5)) for c in 4 * r.normal(size=(10, 5))])
    df = spark.createDataFrame([(k, [float(y) for y in v]) for k, v in enumerate(x)], "vec_id bigint, embedding array<double>")
    got = {}
    for row in topk.top_k(df, df.filter("vec_id % 7 = 0"), 4, data_block=40, query_block=9).orderBy("query_id", "rank").collect():
        got.setdefault(row.query_id, []).append((-row.score, row.vec_id))
    v = np.floor(64 * x)
    assert got == {q: sorted((-int(v[q] @ v[k]), k) for k in range(len(v)) if k != q)[:4] for q in range(0, len(v), 7)}


def test_archives_read_back_and_are_found(spark):
    rows = [(3, "http://www.B.example/x?q=1#f", "héllo\r\n\r\nthere"), (1, "http://a.example/", ""), (2, None, None), (7, "http://b.example/x?q=1", "héllo\r\n\r\nthere"), (8, "bad url [", "z")]
    records, path = warc.archive(spark.createDataFrame(rows, "page_id bigint, url string, html string"))
    got = {x.page_id: x for x in records.collect()}
    assert got[3].record_type == "response" and (got[7].record_type, got[7].refers_to) == ("revisit", 3)
    assert got[2].refers_to == 1 and got[2].payload_bytes == 0 and all(x.intact for x in got.values())
    warc.build_index(records, path + "-index", block_lines=2)
    ix = warc.CaptureIndex(spark, path + "-index")
    found = ix.captures("https://b.example:80/x?q=1")
    assert [c[0] for c in found] == [3, 7]
    head, body = ix.fetch(found[0])
    assert body.decode() == "héllo\r\n\r\nthere" and head["X-Page-Id"] == "3"
    assert ix.captures("http://nowhere.example/") == []


# ---- quality, language model ----


def test_quality_on_held_out_rows(spark):
    from blockdex.llm.common import table

    docs, labels = (table(spark, "/root/testdata/sf0.01", n) for n in ("documents", "labels"))
    out = quality.classify(docs, labels)
    both = out.filter("held_out").join(labels, "doc_id").select("predicted", "quality").collect()
    assert sum(x.predicted == x.quality for x in both) > 0.95 * len(both)
    assert out.count() == docs.count()


def test_quality_of_odd_rows(spark, odd_docs, no_docs):
    labels = spark.createDataFrame([(2, 1), (5, 0), (6, 1), (8, None)], "doc_id bigint, quality int")
    got = quality.classify(odd_docs, labels).collect()
    assert len(got) == 10 and all(0 <= x.score <= 1 for x in got)
    assert quality.classify(no_docs, labels).count() == 0


def test_base_scores_by_brute_force_and_tree_gains(spark, odd_docs, no_docs):
    from blockdex.llm.common import table

    docs = table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text")
    got = {x.doc_id: x for x in suffix_lm.score_corpus(docs).collect()}
    texts = {x.doc_id: (x.text or "").encode().translate(suffix_lm._LOWER).split() + [b"\n"] for x in docs.collect()}
    held = {k: zlib.crc32(str(k).encode()) % 7 == 2 for k in texts}
    c = Counter(w for k, t in texts.items() if not held[k] for w in t)
    n, v = sum(c.values()), len(c)
    for k, t in texts.items():
        assert got[k].held_out == held[k] and got[k].n_tokens == len(t) and got[k].train_tokens == n
        assert got[k].n_known == sum(c[w] > 0 for w in t)
        assert got[k].base_score == pytest.approx(sum(log10((c[w] + 1) / (n + v + 1)) for w in t), abs=1e-6)
    assert sum(x.score - x.base_score for x in got.values()) > 0
    assert suffix_lm.score_corpus(odd_docs).count() == 10 and suffix_lm.score_corpus(no_docs).count() == 0


def _tree_scores(texts, held, depth=3):
    """Scores by definition, with dictionaries: every word, context and count from 3 on."""
    c = Counter(w for k, t in texts.items() if not held[k] for w in t)
    n, v = sum(c.values()), len(c)
    rare = 1 - sum((x + 1) / (n + v + 1) for x in c.values() if x >= 3)
    root = {w: log10((x + 1) / (n + v + 1)) for w, x in c.items() if x >= 3} | {"rare": log10(max(rare, 1e-12))}
    syms = {k: ["start"] + [w if c[w] >= 3 else "rare" for w in t] for k, t in texts.items()}
    grams = Counter(tuple(s[i : i + m]) for k, s in syms.items() if not held[k] for m in range(1, depth + 2) for i in range(len(s) - m + 1))
    gain, other = {(w,): 0.0 for w in root}, {}
    for m in range(2, depth + 2):
        by = {}
        for g, x in grams.items():
            if len(g) == m and x >= 3:
                by.setdefault(g[:-1], []).append((g, x))
        for ctx, cells in by.items():
            own = {g: (x - 0.5) / grams[ctx] for g, x in cells}
            below = {g: 10 ** (root[g[-1]] + gain[g[1:]]) for g, _ in cells}
            rest = log10(max(1 - sum(own.values()), 1e-9) / max(1 - sum(below.values()), 1e-9))
            won = sum(x * log10(own[g] / below[g]) for g, x in cells) + (grams[ctx] - sum(x for _, x in cells)) * rest
            kept = won * np.log(10) > 3 + 2 * len(cells)
            other[ctx] = rest if kept else 0.0
            gain |= {g: log10(own[g]) - root[g[-1]] if kept else gain[g[1:]] for g, _ in cells}
    out = {}
    for k, s in syms.items():
        out[k] = sum(log10((c[w] + 1) / (n + v + 1)) for w in texts[k])
        for i in range(1, len(s)):
            got = 0.0
            for m in range(2, min(depth + 1, i + 1) + 1):
                g = tuple(s[i - m + 1 : i + 1])
                got = gain[g] if g in gain else got + other.get(g[:-1], 0.0)
            out[k] += got
    return out


@pytest.mark.parametrize("chunk", [1 << 19, 2000])
def test_tree_keeps_all_words_and_contexts_of_three_uses(spark, sf, monkeypatch, chunk):
    """With over 200,000 tokens: a floor that rises with their number loses words, contexts and scores."""
    from blockdex.llm.common import table

    monkeypatch.setattr(suffix_lm, "CHUNK", chunk)
    docs = table(spark, sf, "documents").select("doc_id", "text")
    more = [(10_000 + k, "so much of the same " * 900) for k in range(45)] + [(20_000 + k, "zyx wvu tsr qpo") for k in range(5)]
    docs = docs.unionByName(spark.createDataFrame(more, "doc_id bigint, text string"))
    texts = {x.doc_id: (x.text or "").encode().translate(suffix_lm._LOWER).split() + [b"\n"] for x in docs.collect()}
    held = {k: zlib.crc32(str(k).encode()) % 7 == 2 for k in texts}
    assert sum(map(len, texts.values())) > 200_000
    want = _tree_scores(texts, held)
    got = {x.doc_id: x.score for x in suffix_lm.score_corpus(docs).collect()}
    assert got == {k: pytest.approx(x, abs=1e-5) for k, x in want.items()}


# ---- mixing, packing ----


def test_mix_meets_its_targets(spark, odd_docs, no_docs):
    rows = [(k, f"s{k % 4}" if k % 10 else None, 1 + (k * 37) % 90 + (5000 if k == 50 else 0)) for k in range(2000)]
    sized = spark.createDataFrame(rows, "doc_id bigint, source string, size bigint")
    targets = mixing.source_targets(sized)
    t = {x.source: (x.source_size, x.target) for x in targets.collect()}
    # brute force: share by weight, stop at three times the size, share again
    names = sorted((s for s in t if s is not None)) + [None]
    w = {s: 1 + k % 3 for k, s in enumerate(names)}
    total, capped = sum(x for x, _ in t.values()), set()
    while True:
        left = total - sum(3 * t[s][0] for s in capped)
        share = {s: 3 * t[s][0] if s in capped else left * w[s] / sum(w[x] for x in names if x not in capped) for s in names}
        over = {s for s in names if share[s] > 3 * t[s][0] and s not in capped}
        if not over:
            break
        capped |= over
    assert all(t[s][1] == pytest.approx(share[s]) for s in names)
    out = mixing.pareto_mix(sized, targets).collect()
    for s in names:
        own = [x for x in out if x.source == s]
        assert abs(sum(x.taken for x in own) - t[s][1]) <= max(x.size for x in own) / 2 + 1
    assert all(x.taken <= 3 * x.size for x in out) and len(out) == len(rows)
    assert sorted(out) == sorted(mixing.pareto_mix(sized.repartition(7), mixing.source_targets(sized)).collect())
    odd = mixing.sizes(odd_docs)
    assert mixing.pareto_mix(odd, mixing.source_targets(odd)).count() == 10
    none = mixing.sizes(no_docs)
    assert mixing.pareto_mix(none, mixing.source_targets(none)).count() == 0


def test_encoder_equals_the_library():
    e = packing.Encoder(packing.default_vocabulary())
    r = random.Random(2)
    marks = [" ", "  ", "\n", "\t", "a", "B", "é", "'s", "12", ".", "!!", "　", "<|endoftext|>", "日本", "\r\n", "🙂"]
    for _ in range(2000):
        t = "".join(r.choice(marks) for _ in range(r.randint(0, 14)))
        assert np.frombuffer(e.encode(t), "<u4").tolist() == e.whole.encode(t, add_special_tokens=False).ids


def test_bounds_and_bins():
    r = np.random.default_rng(0)
    assert packing.lower_bound(np.bincount([1100] * 7, minlength=2049)) == 7
    for _ in range(20):
        lengths = r.integers(1, 2049, 200)
        bins, offsets, fills = packing.best_fit_decreasing(lengths)
        assert fills.max() <= 2048 and packing.lower_bound(np.bincount(lengths, minlength=2049)) <= len(fills)
        assert (np.bincount(bins, lengths) == fills).all()


def test_packing_is_gapless(odd_docs, no_docs):
    out = packing.pack_documents(odd_docs, group_pieces=3).collect()
    by = {}
    for x in out:
        by.setdefault(x.sequence_id, []).append((x.offset, x.length))
    for own in by.values():
        at = 0
        for o, n in sorted(own):
            assert o == at
            at += n
        assert at <= 2048
    long = sorted((x.piece, x.start, x.length) for x in out if x.doc_id == 5)
    assert long[0][2] <= 2048 and all(n == 2048 for _, _, n in long[1:]) and [s for _, s, _ in long] == np.cumsum([0] + [n for _, _, n in long[:-1]]).tolist()
    assert packing.pack_documents(no_docs).count() == 0


# ---- registered queries and the pipeline ----


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_its_oracle(name, spark, sf):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "conversations"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(ORACLES[name]).fetchall()
    cols = [x[0] for x in con.sql(ORACLES[name]).description]
    got = [tuple(r) for r in QUERIES[name](spark, sf).select(*cols).collect()]
    assert sorted(got, key=repr) == sorted(want, key=repr)


def test_pipeline_keeps_one_of_each_and_packs_all(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    now = docs
    for name, stage in corpus_pipeline.STAGES[:3]:
        now = stage(spark, now, sf)
        assert now.columns == docs.columns
    low = [r.text.encode().lower() for r in now.select("text").collect()]
    assert len(low) == len(set(low))
    packed = corpus_pipeline.run(spark, sf)
    assert packed.count() > 0
