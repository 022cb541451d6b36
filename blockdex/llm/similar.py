"""Near-duplicates by shingle similarity: the wide form of the fingerprint operator.

At a similarity of 0.8 the 64 majority bits of two texts differ in about 10 places and
up to 20, and by estimate no division of 64 bits keeps both probes and candidates few at such a radius.
So the fingerprint gets wide positions, each the least of one hash over the shingles, which
agree with a probability equal to the similarity.  The pigeonhole step is as before: groups
of positions, probed with threshold zero, then a test of the majority bits inside the
join, then the exact similarity of the shingle sets.  Pairs whose 64 majority bits differ in few
places, as the narrow operator finds them, are candidates too and get the same exact test.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh, materialise, text_or_empty
from .components import components
from .simhash import _LOWER, _signed, links as fingerprint_links

#: 20 groups of 5 positions miss a pair of similarity 0.8 with probability 4e-4, one of 0.9 with 1e-8.
GROUPS, ROWS = 20, 5
#: Five standard deviations above the bits that differ at a similarity of 0.8.
BITS_APART = 24
#: Buckets of more members are compared through leaders first, and all the way only across components.
SMALL, LEADERS = 12, 3
#: The last comparison counts common hashes among this many least ones of each set: exact for sets up to this size, with
#: room for four standard deviations (SLACK) beyond it.  Every pair it keeps gets the exact test on whole sets.
LEAST, SLACK = 512, 4
#: A larger bucket is compared block by block: so many members against so many in one key of that join.
BLOCK = 512
_MULTIPLIERS = np.random.default_rng(20240229).integers(1, 1 << 63, (GROUPS * ROWS, 1), np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_set(text: bytes, words: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the shingles; a shorter text is one shingle, a text without words has none."""
    import xxhash

    w = text.translate(_LOWER).split()
    if not w:
        return np.empty(0, np.uint64)
    n = len(w) - words + 1
    shingles = map(b" ".join, zip(*(w[k : k + n] for k in range(words)))) if n > 0 else [b" ".join(w)]
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, shingles), np.uint64, max(n, 1)))


def _group_keys(s: np.ndarray) -> np.ndarray:
    """One 64-bit key for each group of positions."""
    least = np.full((GROUPS * ROWS, 1), np.iinfo(np.uint64).max, np.uint64)
    for k in range(0, len(s), 4096):
        h = s[None, k : k + 4096] * _MULTIPLIERS
        h ^= h >> np.uint64(29)
        np.minimum(least, h.min(1, keepdims=True), out=least)
    key = np.arange(1, GROUPS + 1, dtype=np.uint64)
    for part in least.reshape(GROUPS, ROWS).T:
        key = (key ^ part) * np.uint64(0x9E3779B97F4A7C15)
        key ^= key >> np.uint64(32)
    return key


def _majority(s: np.ndarray) -> int:
    votes = np.zeros(64, np.int64)
    for k in range(0, len(s), 4096):
        votes += np.unpackbits(s[k : k + 4096].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * votes > len(s)).tobytes(), "big")


def _node(s: np.ndarray) -> int:
    """Identity of a shingle set: equal sets are one node."""
    import xxhash

    return _signed(xxhash.xxh64_intdigest(s.tobytes()))


def _texts(batch: pa.RecordBatch, col: int) -> Iterator[bytes]:
    return (t.as_buffer().to_pybytes() for t in batch.column(col).cast(pa.large_binary()))


def wide_fingerprints(docs: DataFrame, words: int = 5) -> DataFrame:
    """(doc_id, th, node, n, fp, keys) of the columns doc_id and t of ``docs``; th is a hash of the text as it stands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            node, n, fp, keys = [], [], [], [np.empty(0, np.int64)]
            for t in _texts(b, 2):
                s = shingle_set(t, words)
                node.append(_node(s))
                n.append(len(s))
                fp.append(_signed(_majority(s)))
                keys.append(_group_keys(s).view(np.int64))
            cols = [pa.array(x, pa.int64()) for x in (node, n, fp)]
            yield pa.record_batch([b.column(0), b.column(1), *cols, pa.ListArray.from_arrays(np.arange(len(n) + 1, dtype=np.int32) * GROUPS, np.concatenate(keys))], names=["doc_id", "th", "node", "n", "fp", "keys"])

    return docs.select("doc_id", F.xxhash64("t").alias("th"), "t").mapInArrow(run, "doc_id bigint, th bigint, node bigint, n bigint, fp bigint, keys array<bigint>")


def _texts_of(nodes: DataFrame, reps: DataFrame, docs: DataFrame) -> DataFrame:
    """Column t of one row at least for each of ``nodes``."""
    return docs.join(reps.join(nodes, "node", "left_semi").select("doc_id"), "doc_id", "left_semi").select("t")


def least_hashes(nodes: DataFrame, reps: DataFrame, docs: DataFrame, words: int) -> DataFrame:
    """(node, least) of the distinct ``nodes``: low halves of the LEAST smallest hashes of each set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = [shingle_set(t, words) for t in _texts(b, 0)]
            yield pa.record_batch([pa.array([_node(x) for x in s], pa.int64()), pa.array([x[:LEAST].astype(np.uint32).view(np.int32) for x in s], pa.list_(pa.int32()))], names=["node", "least"])

    return _texts_of(nodes, reps, docs).mapInArrow(run, "node bigint, least array<int>").join(nodes, "node", "left_semi").dropDuplicates(["node"])


def may_be_similar(x: Column, y: Column, n_x: Column, n_y: Column, similarity: float) -> Column:
    """Whether sets of sizes n_x and n_y with least hashes x and y can have the similarity.

    With both sets whole this is their similarity.  Of a larger set's LEAST hashes at least the share
    ``similarity`` is expected in the other's, for each set has at most 1/similarity times the common hashes."""
    common = F.size(F.array_intersect(x, y))
    enough = LEAST * similarity - SLACK * (LEAST * similarity * (1 - similarity)) ** 0.5
    return common >= F.when(F.greatest(n_x, n_y) <= LEAST, (n_x + n_y) * (similarity / (1 + similarity)) - 1e-6).otherwise(enough)


def verified(pairs: DataFrame, reps: DataFrame, docs: DataFrame, similarity: float, words: int) -> DataFrame:
    """Those (a, b) of the distinct node pairs whose shingle sets are similar enough.

    Only texts of nodes in some pair are read again; their sets go to the pairs by joins."""
    used = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            s = [shingle_set(t, words) for t in _texts(b, 0)]
            yield pa.record_batch([pa.array([_node(x) for x in s], pa.int64()), pa.array([x.tobytes() for x in s], pa.binary())], names=["node", "s"])

    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for x, y in zip(b.column(2), b.column(3), strict=True):
                u, v = (np.frombuffer(z.as_buffer(), np.uint64) for z in (x, y))
                common = len(np.intersect1d(u, v, assume_unique=True))
                keep.append(common >= similarity * (len(u) + len(v) - common))
            yield b.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    have = _texts_of(used, reps, docs).mapInArrow(sets, "node bigint, s binary").join(used, "node", "left_semi").dropDuplicates(["node"])
    have = materialise(have, "sets")
    side = lambda c: have.select(F.col("node").alias(c), F.col("s").alias(f"s_{c}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "s_a", "s_b").mapInArrow(test, "a bigint, b bigint")


def _fingerprint_pairs(one: DataFrame, radius: int) -> DataFrame:
    """(a, b) candidate nodes whose majority bits are equal or linked: of nodes with equal bits each is
    paired with the first, and linked bits pair their first nodes."""
    firsts = materialise(one.groupBy("fp").agg(F.min("node").alias("first"), F.count(F.lit(1)).alias("c")), "firsts")
    same = one.join(firsts.filter("c > 1"), "fp").filter("node <> first").select("node", F.col("first").alias("other"))
    of = lambda c: firsts.select(F.col("fp").alias(c), F.col("first").alias(f"node_{c}"))
    linked = fingerprint_links(firsts.select("fp"), radius).join(of("a"), "a").join(of("b"), "b").select(F.col("node_a").alias("node"), F.col("node_b").alias("other"))
    return same.unionByName(linked).select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b"))


def similar_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, similarity: float = 0.8, radius: int = 4) -> DataFrame:
    """(doc_id, th, class, component_id) of every row of ``docs``; component_id is the smallest doc_id
    reachable over links of at least ``similarity``, the Jaccard similarity of the sets of word shingles;
    class is the same for rows that are, whatever their ids, and th is xxhash64 of the text, which tells rows that repeat an id apart.

    Equal sets are one node.  Members of small buckets are all compared.  In a large one every
    member is compared with a few leaders, then with the member that has most links; what
    is still in different components is compared in full, by least hashes before texts.  So a group of thousands of
    copies costs few comparisons a member, and no pair that shares a bucket and could join two
    components is left out, but for sets of more than LEAST shingles by the chance that SLACK leaves;
    a pair that shares no bucket (see GROUPS) is found only by its majority bits, if they differ in ``radius`` places at most.
    Null and empty texts have no shingles and are one class; texts shorter than a shingle are
    linked if they have the same words; repeated rows keep their own result row; null ids are no smallest id
    unless a class has no other; an empty table gives an empty result; other columns are ignored."""
    src = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), text_or_empty(text_col).alias("t"))
    marked = materialise(wide_fingerprints(src, words), "wide")
    reps = materialise(marked.groupBy("node").agg(F.min("doc_id").alias("doc_id")), "reps")
    one = materialise(marked.filter("n > 0").select("node", "n", "fp", "keys").dropDuplicates(["node"]), "one")
    keyed = one.select("node", "n", "fp", F.explode("keys").alias("k"))
    rank = lambda j: F.xxhash64("node", F.lit(j))
    member = F.struct("node", "n", "fp")
    leaders = F.array(*[F.min_by(member, rank(j)) for j in range(LEADERS)])
    # small tables by key are written before they are joined, so a join has plain shuffles, which can be split where a key is hot
    shared = materialise(keyed.groupBy("k").agg(F.count(F.lit(1)).alias("c"), leaders.alias("leaders")).filter("c > 1"), "shared")
    held = materialise(keyed.join(shared, "k").select("k", "node", "n", "fp", "c", F.when(F.col("c") > SMALL, F.col("leaders")).alias("leaders")), "buckets")

    def near(x, y):
        """The tests that need no text: order, sizes, majority bits."""
        sizes = F.least(x["n"], y["n"]) >= F.greatest(x["n"], y["n"]) * similarity
        return (x["node"] != y["node"]) & sizes & (F.bit_count(x["fp"].bitwiseXOR(y["fp"])) <= BITS_APART)

    def ordered(x, y):
        return F.least(x["node"], y["node"]).alias("a"), F.greatest(x["node"], y["node"]).alias("b")

    def with_leader(df: DataFrame) -> DataFrame:
        return df.filter(near(member, F.col("leader"))).select(*ordered(member, F.col("leader"))).distinct()

    few = held.filter(F.col("c") <= SMALL).select("k", member.alias("m"))
    other = few.select("k", F.col("m").alias("o"))
    inside = few.join(other, "k").filter((F.col("m.node") < F.col("o.node")) & near(F.col("m"), F.col("o"))).select(*ordered(F.col("m"), F.col("o")))
    many = held.filter(F.col("c") > SMALL)
    led = with_leader(many.select("node", "n", "fp", F.explode("leaders").alias("leader")))
    tried = materialise(inside.unionByName(led).unionByName(_fingerprint_pairs(one.select("node", "fp"), radius)).distinct(), "pairs")
    links = materialise(verified(tried, reps, src, similarity, words), "links")
    if not many.isEmpty():
        degree = links.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("degree"))
        graded = many.join(materialise(degree, "degree"), "node", "left").select("k", "node", "n", "fp", F.coalesce("degree", F.lit(0)).alias("degree"))
        hubs = materialise(graded.groupBy("k").agg(F.max_by(member, F.struct("degree", "node")).alias("leader")), "hubs")
        more = with_leader(many.select("k", "node", "n", "fp").join(hubs, "k")).join(tried, ["a", "b"], "left_anti")
        more = materialise(more, "pairs")
        links = materialise(links.unionByName(verified(more, reps, src, similarity, words)), "links")
        tried = tried.unionByName(more)
        roots = materialise(components(links), "roots")
        placed = many.select("k", "node", "n", "fp").join(roots, "node", "left").select("k", F.coalesce("root", "node").alias("root"), member.alias("m"))
        # only buckets that still hold several components
        open_ = placed.groupBy("k").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.ceil(F.count(F.lit(1)) / BLOCK).alias("blocks")).filter("lo < hi").select("k", "blocks")
        placed = materialise(placed.join(materialise(open_, "open"), "k"), "open")
        least = least_hashes(placed.select("m.node").distinct(), reps, src, words)
        placed = materialise(placed.withColumn("node", F.col("m.node")).join(least, "node").drop("node"), "open")
        own, every = F.pmod(F.xxhash64("m.node"), "blocks"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1))
        # little data and much work: the number of partitions is given, so they are not merged
        parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        right = placed.select("k", every.alias("i"), own.alias("j"), F.col("root").alias("root2"), F.col("m").alias("o"), F.col("least").alias("least2")).repartition(parts, "k", "i", "j")
        left = placed.select("k", own.alias("i"), every.alias("j"), "root", "m", "least").repartition(parts, "k", "i", "j")
        alike = near(F.col("m"), F.col("o")) & may_be_similar(F.col("least"), F.col("least2"), F.col("m.n"), F.col("o.n"), similarity)
        cross = left.join(right, ["k", "i", "j"]).filter((F.col("root") < F.col("root2")) & alike).select(*ordered(F.col("m"), F.col("o"))).distinct()
        cross = materialise(cross.join(tried, ["a", "b"], "left_anti"), "pairs")
        links = verified(cross, reps, src, similarity, words).unionByName(roots.select(F.col("node").alias("a"), F.col("root").alias("b")))
        links = materialise(links, "links")
    roots = materialise(components(links), "roots")
    low = materialise(reps.join(roots, "node").groupBy("root").agg(F.min("doc_id").alias("low")), "low")
    moved = roots.join(low, "root").select("node", "root", "low")
    classes = materialise(reps.join(moved, "node", "left").select("node", F.coalesce("root", "node").alias("class"), F.when(F.col("root").isNull(), F.col("doc_id")).otherwise(F.col("low")).alias("component_id")), "classes")
    return marked.select("doc_id", "th", "node").join(classes, "node").select("doc_id", "th", "class", "component_id")


def distinct_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of ``docs``, all columns, that stay: of each class of near-duplicates the row with the smallest id, once.

    Rows that repeat an id are told apart by their texts; where the id that stays is repeated
    in its class, the text of least hash stays, and of equal rows one.  What goes is a list of ids and hashes."""
    th, gone_id = fresh(docs, "_th"), fresh(docs, "_gone")
    classes = materialise(similar_classes(docs, id_col, text_col, words, similarity), "members")
    stays = F.col("doc_id").eqNullSafe(F.col("component_id"))
    gone = classes.filter(~stays).select("doc_id", "th")
    again = classes.filter(stays).groupBy("class", "doc_id").agg(F.count(F.lit(1)).alias("n"), F.min("th").alias("first")).filter("n > 1")
    again = materialise(again, "again")
    repeated = not again.isEmpty()
    if repeated:
        more = classes.filter(stays).join(again.select("class", "first"), "class").filter("th <> first").select("doc_id", "th")
        gone = gone.unionByName(more)
    gone = gone.distinct().select(F.col("doc_id").alias(gone_id), F.col("th").alias(f"{gone_id}_th"))
    rows = docs.withColumn(th, F.xxhash64(text_or_empty(text_col)))
    same = F.col(id_col).cast("bigint").eqNullSafe(F.col(gone_id)) & (F.col(th) == F.col(f"{gone_id}_th"))
    kept = rows.join(gone, same, "left_anti")
    if repeated:
        ids = again.select(F.col("doc_id").alias(gone_id), F.col("first").alias(f"{gone_id}_th"))
        kept = kept.join(ids, same, "left_anti").unionByName(kept.join(ids, same, "left_semi").dropDuplicates([id_col, th]))
    return kept.select(*docs.columns)
