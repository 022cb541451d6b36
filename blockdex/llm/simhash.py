"""SimHash near-duplicates by the generalised pigeonhole rule.

Fingerprints are 64-bit majority votes over hashed word shingles.  Two of them
link when they differ in at most ``radius`` bits.  The bits are divided into m
groups, correlated bits together, and group i gets a threshold t_i >= -1 with
sum(t_i) = radius - m + 1.  A linked pair must then differ in at most t_i bits
within some group i, so probing each group's value ball of radius t_i misses
nothing; a group with t_i = -1 is not probed at all.  m and the thresholds come
from a dynamic programme over estimated probe and candidate counts, so more
data lead to fewer, wider groups and candidates stay few.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, UPPER, materialise, text_or_empty
from .components import components

BITS = 64
#: Relative costs of moving one probe and of testing one candidate pair.
PROBE_COST, CANDIDATE_COST, MOST_MASKS = 1.0, 0.15, 2000
_LOWER = bytes.maketrans(UPPER.encode(), LOWER.encode())
_BIT_OF_BYTE = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.int64)


def fingerprint_of(text: bytes, words: int = 4) -> int:
    """64-bit fingerprint of one UTF-8 text, as an unsigned integer."""
    import xxhash

    w = text.translate(_LOWER).split()
    if not w:
        return 0
    h64 = xxhash.xxh64_intdigest
    n = len(w) - words + 1
    shingles = map(b" ".join, zip(*(w[k : k + n] for k in range(words)))) if n > 0 else [b" ".join(w)]
    h = np.fromiter((h64(s, 42) for s in shingles), np.uint64, max(n, 1))
    if len(h) < 2000:
        votes = np.unpackbits(h.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int32)
    else:
        by = h.astype(">u8").view(np.uint8).reshape(-1, 8)
        votes = np.concatenate([np.bincount(by[:, k], minlength=256) @ _BIT_OF_BYTE for k in range(8)])
    return int.from_bytes(np.packbits(2 * votes > len(h)).tobytes(), "big")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4) -> DataFrame:
    """(doc_id, fp BIGINT) for every row; null text counts as empty and gives 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = np.fromiter((fingerprint_of(t.as_buffer().to_pybytes(), words) for t in b.column(1).cast(pa.large_binary())), np.uint64, b.num_rows)
            yield pa.record_batch([b.column(0), pa.array(out.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), text_or_empty(text_col).alias("t")).mapInArrow(run, "doc_id bigint, fp bigint")


def bit_counts(fps: DataFrame) -> tuple[int, np.ndarray]:
    """Number of rows and the 64 x 64 matrix of joint set bits, over all rows of column fp."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        joint, n = np.zeros((BITS, BITS), np.int64), 0
        for b in batches:
            x = np.unpackbits(b.column(0).to_numpy(zero_copy_only=False).astype(">i8").view(np.uint8).reshape(-1, 8), axis=1).astype(np.float32)
            for k in range(0, len(x), 1 << 20):
                part = x[k : k + (1 << 20)]
                joint += (part.T @ part).astype(np.int64)
            n += len(x)
        if n:
            yield pa.record_batch([pa.array(range(BITS), pa.int32()), pa.array(joint.tolist(), pa.list_(pa.int64())), pa.array([n] * BITS, pa.int64())], names=["i", "joint", "n"])

    part = fps.select("fp").mapInArrow(run, "i int, joint array<bigint>, n bigint")
    rows = part.groupBy("i").agg(F.sum("n").alias("n"), *[F.sum(F.col("joint")[j]).alias(f"j{j}") for j in range(BITS)]).collect()
    m = np.zeros((BITS, BITS))
    for r in rows:
        m[r["i"]] = [r[f"j{j}"] for j in range(BITS)]
    return (rows[0]["n"] if rows else 0), m


def group_bits(joint: np.ndarray, n: int, m: int) -> list[list[int]]:
    """Divide bit places (0 = highest bit) into m groups of near-equal width, each grown
    from the most correlated free pair by the bit most correlated with the group."""
    p = np.diag(joint) / max(n, 1)
    sd = np.sqrt(np.maximum(p * (1 - p), 1e-12))
    corr = np.abs(joint / max(n, 1) - np.outer(p, p)) / np.outer(sd, sd)
    np.fill_diagonal(corr, -1)
    free, groups = set(range(BITS)), []
    for g in range(m):
        width = BITS // m + (g < BITS % m)
        left = sorted(free)
        if len(left) <= width:
            groups.append(left)
            break
        sub = corr[np.ix_(left, left)]
        a, b = np.unravel_index(np.argmax(sub), sub.shape)
        own = [left[a], left[b]]
        while len(own) < width:
            rest = [x for x in left if x not in own]
            own.append(rest[int(np.argmax(corr[np.ix_(rest, own)].mean(1)))])
        groups.append(sorted(own))
        free -= set(own)
    return groups


@dataclass(frozen=True)
class Plan:
    """Bit groups (as masks), their thresholds, and what they are expected to cost."""

    masks: tuple[int, ...]
    thresholds: tuple[int, ...]
    cost: float


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def _mask(places: list[int]) -> int:
    return sum(1 << (BITS - 1 - p) for p in places)


def allocate(groups: list[list[int]], pairs: list[float], p: np.ndarray, n: int, radius: int) -> Plan | None:
    """Thresholds of least cost with sum radius - m + 1, by dynamic programming over groups.

    pairs[i] is the number of pairs that agree on group i; pairs within distance e
    are carried on from it by the distribution of a sum of independent bit differences."""
    m = len(groups)
    options: list[dict[int, float]] = []
    for own, equal in zip(groups, pairs, strict=True):
        dist = np.array([1.0])
        for b in own:
            r = 2 * p[b] * (1 - p[b])
            dist = np.convolve(dist, [1 - r, r])
        cost, ball, cands = {-1: 0.0}, 0, 0.0
        for e in range(radius + 1):
            if e > len(own):
                break
            ball += comb(len(own), e)
            if ball > MOST_MASKS:
                break
            cands += dist[e] / max(dist[0], 1e-12) * equal
            cost[e] = PROBE_COST * n * (ball + 1) + CANDIDATE_COST * cands
        options.append(cost)
    best: dict[int, tuple[float, tuple[int, ...]]] = {0: (0.0, ())}
    for cost in options:
        nxt: dict[int, tuple[float, tuple[int, ...]]] = {}
        for s, (c, ts) in best.items():
            for t, x in cost.items():
                if s + t not in nxt or c + x < nxt[s + t][0]:
                    nxt[s + t] = (c + x, (*ts, t))
        best = nxt
    if radius - m + 1 not in best:
        return None
    c, ts = best[radius - m + 1]
    return Plan(tuple(_mask(g) for g in groups), ts, c)


def plan_probes(fps: DataFrame, radius: int = 4, most_groups: int = 6) -> Plan:
    """Choose the bit groups and thresholds for distinct fingerprints ``fps`` (column fp)."""
    n, joint = bit_counts(fps)
    p = np.diag(joint) / max(n, 1)
    divisions = {m: group_bits(joint, n, m) for m in range(2, most_groups + 1)}
    flat = [(m, g, _signed(_mask(own))) for m, groups in divisions.items() for g, own in enumerate(groups)]
    keyed = fps.select(F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.col("fp").bitwiseAND(F.lit(x)).alias("v")) for k, (_, _, x) in enumerate(flat)])).alias("e")).select("e.*")
    equal = {r["k"]: float(r["pairs"]) for r in keyed.groupBy("k", "v").agg(F.count(F.lit(1)).cast("double").alias("c")).groupBy("k").agg(F.sum((F.col("c") * F.col("c") - F.col("c")) / 2).alias("pairs")).collect()}
    plans = []
    for m, groups in divisions.items():
        pairs = [equal.get(k, 0.0) for k, (mm, _, _) in enumerate(flat) if mm == m]
        if plan := allocate(groups, pairs, p, n, radius):
            plans.append(plan)
    return min(plans, key=lambda x: x.cost)


def ball(mask: int, t: int) -> list[int]:
    """All xor patterns within ``mask`` of at most t bits."""
    bits = [1 << b for b in range(BITS) if mask >> b & 1]
    return [_signed(sum(c)) for e in range(t + 1) for c in combinations(bits, e)]


def links(fps: DataFrame, radius: int = 4, plan: Plan | None = None) -> DataFrame:
    """(a, b) fingerprints with a < b that differ in at most ``radius`` bits.

    ``fps`` holds distinct fingerprints; a pair may come more than once, from
    several groups.  The residual test runs inside the join, so candidates that
    fail it are never made into rows."""
    plan = plan or plan_probes(fps, radius)
    index = probe = None
    for g, (mask, t) in enumerate(zip(plan.masks, plan.thresholds, strict=True)):
        if t < 0:
            continue
        key = F.col("fp").bitwiseAND(F.lit(_signed(mask)))
        i = fps.select(F.lit(g).alias("g"), key.alias("k"), F.col("fp").alias("b"))
        q = fps.select(F.lit(g).alias("g"), key.alias("k0"), F.col("fp").alias("a"), F.explode(F.lit(ball(mask, t))).alias("m")).select("g", F.col("k0").bitwiseXOR(F.col("m")).alias("k"), "a")
        index, probe = (i, q) if index is None else (index.unionByName(i), probe.unionByName(q))
    near = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius
    return probe.join(index, ["g", "k"]).filter((F.col("a") < F.col("b")) & near).select("a", "b")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4, radius: int = 4) -> DataFrame:
    """(doc_id, fp, component_id) of every row of ``docs``.

    component_id is the smallest doc_id that links reach, the row's own included.
    Equal fingerprints are one node, so thousands of copies cost one probe; links
    are searched among distinct fingerprints only.  Null and empty texts have
    fingerprint 0 and link like any other; an empty table gives an empty result;
    repeated rows keep their own result row; other columns are ignored."""
    marked = materialise(fingerprints(docs, id_col, text_col, words), "fp")
    nodes = materialise(marked.groupBy("fp").agg(F.min("doc_id").alias("rep")), "nodes")
    roots = materialise(components(links(nodes.select("fp"), radius)), "roots")
    low = materialise(nodes.join(roots, nodes.fp == roots.node).groupBy("root").agg(F.min("rep").alias("low")), "low")
    moved = roots.join(low, "root").select(F.col("node").alias("fp"), "low")
    classes = materialise(nodes.join(moved, "fp", "left").select("fp", F.coalesce("low", "rep").alias("component_id")), "classes")
    return marked.join(classes, "fp").select("doc_id", "fp", "component_id")


def fp_hex(c: str = "fp"):
    return F.lpad(F.lower(F.hex(F.col(c))), 16, "0")
