"""Queries over a block index, and over relations and triples seen as words."""

from __future__ import annotations

from bisect import bisect_right
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import words
from .build import BlockIndex, ManyIndexes
from .vocabulary import word_id

TOP = "\U0010ffff"


def parse(term: str) -> tuple[str, bool]:
    """(folded word, is prefix): a trailing * asks for a prefix."""
    return (term[:-1].lower(), True) if term.endswith("*") else (term.lower(), False)


def blocks_of(ix: BlockIndex, term: str) -> list[int]:
    """Blocks of one index whose word range meets a term, by two binary searches on the driver."""
    word, prefix = parse(term)
    a = bisect_right(ix.lows, word) - 1
    b = bisect_right(ix.lows, word + TOP) - 1 if prefix else a
    return list(range(max(0, a), b + 1))


def _matches(term: str) -> Column:
    word, prefix = parse(term)
    return F.col("word").startswith(word) if prefix else F.col("word") == word


def _any(terms: list[str]) -> Column:
    return reduce(lambda a, b: a | b, (_matches(t) for t in terms))


def hits(ix: BlockIndex | ManyIndexes, terms: list[str]) -> DataFrame:
    """(word, doc_id, pos) of every occurrence of any term.  Only the terms' blocks are read,
    and of the vocabulary only the rows that the word ranges let through; documents not
    written yet are searched as they are.  Several indexes answer each for its own documents."""
    out = None
    for p in ix.parts:
        blocks = sorted({b for t in terms for b in blocks_of(p, t)})
        # a word known from several batches has a row for each: one is enough
        vocab = p.fragments.filter(_any(terms)).select("word", "word_id").distinct()
        found = p.postings(blocks).join(vocab, "word_id").select("word", "doc_id", "pos")
        if p.recent is not None:
            found = found.unionByName(p.recent_occurrences().filter(_any(terms)).select("word", "doc_id", "pos"))
        out = found if out is None else out.unionByName(found)
    return out


def word_query(ix: BlockIndex | ManyIndexes, word: str) -> DataFrame:
    """(doc_id, tf) of documents with a word; its id is a hash, so the vocabulary is not read."""
    out = None
    ids = ix.spark.range(1).select(word_id(word=F.lit(word.lower())).alias("i"))
    for p in ix.parts:
        rows = p.postings(blocks_of(p, word)).join(F.broadcast(ids), F.col("word_id") == F.col("i")).select("doc_id")
        if p.recent is not None:
            rows = rows.unionByName(p.recent_occurrences().filter(_matches(word)).select("doc_id"))
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("doc_id").agg(F.count(F.lit(1)).alias("tf"))


def prefix_query(ix: BlockIndex, prefix: str) -> DataFrame:
    """(word, doc_id, tf) for all words with a prefix."""
    return hits(ix, [prefix.rstrip("*") + "*"]).groupBy("word", "doc_id").agg(F.count(F.lit(1)).alias("tf"))


def and_query(ix: BlockIndex, groups: list[list[str]]) -> DataFrame:
    """(doc_id) of documents with a term of every group; terms may be prefixes.

    One pass: every occurrence sets its groups' bits, and a document needs them all."""
    bits = reduce(lambda a, b: a.bitwiseOR(b), (F.when(reduce(lambda x, y: x | y, (_matches(t) for t in g)), F.lit(1 << k)).otherwise(F.lit(0)) for k, g in enumerate(groups)))
    rows = hits(ix, [t for g in groups for t in g]).select("doc_id", bits.alias("b"))
    return rows.groupBy("doc_id").agg(F.bit_or("b").alias("b")).filter(F.col("b") == (1 << len(groups)) - 1).select("doc_id")


def or_query(ix: BlockIndex, terms: list[str]) -> DataFrame:
    return hits(ix, terms).select("doc_id").distinct()


def autocomplete(ix: BlockIndex, terms: list[str], prefix: str, k: int = 10) -> DataFrame:
    """(word, docs): completions of a last word that lead to a hit, most documents first."""
    last = hits(ix, [prefix.rstrip("*") + "*"])
    if terms:
        last = last.join(and_query(ix, [[t] for t in terms]), "doc_id", "left_semi")
    return last.select("word", "doc_id").distinct().groupBy("word").agg(F.count(F.lit(1)).alias("docs")).orderBy(F.desc("docs"), "word").limit(k)


def facet_words(docs: DataFrame, fields: list[str]) -> DataFrame:
    """Artificial words field:value of each document, at position 0."""
    pairs = F.array(*[F.when(F.col(f).isNotNull(), F.concat(F.lit(f"{f}:"), F.lower(F.col(f).cast("string")))) for f in fields])
    return docs.select("doc_id", F.lit(0).alias("pos"), F.explode(F.filter(pairs, lambda x: x.isNotNull())).alias("word"))


def facets(ix: BlockIndex, terms: list[str], fields: list[str], top: int = 4) -> DataFrame:
    """(field, value, docs, place): the most frequent values of each field among the hits."""
    found = and_query(ix, [[t] for t in terms])
    rows = hits(ix, [f"{f}:*" for f in fields]).join(found, "doc_id", "left_semi")
    counts = rows.groupBy(F.substring_index("word", ":", 1).alias("field"), F.substring_index("word", ":", -1).alias("value")).agg(F.countDistinct("doc_id").alias("docs"))
    w = Window.partitionBy("field").orderBy(F.desc("docs"), "value")
    return counts.withColumn("place", F.row_number().over(w)).filter(F.col("place") <= top)


def expand_query(ix: BlockIndex, groups: list[list[str]]) -> DataFrame:
    """Synonyms: OR within a group, AND between groups."""
    return and_query(ix, groups)


def similar_words(vocab: DataFrame, word: str, distance: int | None = None, *more: str) -> DataFrame:
    """(word, cf, distance, more columns...) of words within an edit distance, counted in letters of any script; lengths are compared first."""
    d = distance if distance is not None else (1 if len(word) <= 5 else 2)
    near = vocab.filter(F.length("word").between(len(word) - d, len(word) + d))
    return near.withColumn("distance", F.levenshtein("word", F.lit(word))).filter(F.col("distance") <= d).select("word", "cf", "distance", *more)


def deletions(word: Column, most: int = 1) -> Column:
    """A word and all it becomes by deleting up to ``most`` (1 or 2) letters."""
    one = lambda w: F.transform(F.sequence(F.lit(1), F.length(w)), lambda i: F.concat(F.substring(w, F.lit(1), i - 1), F.substr(w, i + 1)))
    first = F.when(F.length(word) > 0, one(word)).otherwise(F.array(F.lit("")))
    out = F.concat(F.array(word), first)
    if most > 1:
        out = F.concat(out, F.flatten(F.transform(first, lambda w: F.when(F.length(w) > 0, one(w)).otherwise(F.array(F.lit(""))))))
    return F.array_distinct(out)


def similar_words_join(vocab: DataFrame, queries: DataFrame, distance: int = 1) -> DataFrame:
    """(query, word) pairs within an edit distance for many queries, by an equi-join on shared
    deletions: two words within d edits share a form of each with at most d letters deleted."""
    v = vocab.select("word", F.explode(deletions(F.col("word"), distance)).alias("form"))
    q = queries.select("query", F.explode(deletions(F.col("query"), distance)).alias("form"))
    return q.join(v, "form").filter(F.levenshtein("query", "word") <= distance).select("query", "word").distinct()


def fuzzy_query(ix: BlockIndex | ManyIndexes, word: str, distance: int | None = None, among: Column | None = None) -> DataFrame:
    """(doc_id) of documents with a word like ``word``, of those words that ``among`` lets through.

    The like words stay a table, however many; the driver learns only which blocks (k at most) hold them."""
    out = None
    for p in ix.parts:
        words_ = p.fragments if among is None else p.fragments.filter(among)
        near = similar_words(words_, word, distance, "word_id", "block_id").distinct()
        blocks = [r[0] for r in near.select("block_id").distinct().collect()]
        rows = p.postings(blocks).join(near.select("word_id").distinct(), "word_id", "left_semi").select("doc_id")
        if p.recent is not None:
            new = p.recent_occurrences().withColumn("cf", F.lit(1))
            rows = rows.unionByName(similar_words(new if among is None else new.filter(among), word, distance, "doc_id").select("doc_id"))
        out = rows if out is None else out.unionByName(rows)
    return out.distinct()


def phrase_query(ix: BlockIndex, phrase: str) -> DataFrame:
    """(doc_id, pos) where the words follow each other; every word sets its bit at the phrase's start."""
    ws = phrase.lower().split()
    rows = hits(ix, list(dict.fromkeys(ws)))
    places = F.filter(F.array(*[F.when(F.col("word") == w, F.struct((F.col("pos") - k).alias("start"), F.lit(1 << k).alias("bit"))) for k, w in enumerate(ws)]), lambda x: x.isNotNull())
    starts = rows.select("doc_id", F.explode(places).alias("e")).select("doc_id", "e.start", "e.bit")
    return starts.groupBy("doc_id", "start").agg(F.bit_or("bit").alias("b")).filter(F.col("b") == (1 << len(ws)) - 1).select("doc_id", F.col("start").alias("pos"))


def near_query(ix: BlockIndex, a: str, b: str, within: int) -> DataFrame:
    """(doc_id) of documents where two words are at most ``within`` places apart.

    An equi-join on buckets of positions, each occurrence of one word offered to the
    bucket beside it too, and then the distance test."""
    rows = hits(ix, [a, b])
    bucket = F.floor(F.col("pos") / within)
    left = rows.filter(F.col("word") == a.lower()).select("doc_id", F.col("pos").alias("p"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("k"))
    right = rows.filter(F.col("word") == b.lower()).select("doc_id", F.col("pos").alias("q"), bucket.alias("k"))
    return left.join(right, ["doc_id", "k"]).filter((F.abs(F.col("p") - F.col("q")) <= within) & (F.col("p") != F.col("q"))).select("doc_id").distinct()


def top_hits(ix: BlockIndex, terms: list[str], n_docs: int, k: int = 10, offset: int = 0) -> DataFrame:
    """(doc_id, score, place): sum of tf * ln(1 + N / df) over the terms; ties by doc_id."""
    rows = hits(ix, terms).groupBy("word", "doc_id").agg(F.count(F.lit(1)).alias("tf"))
    df = ix.vocabulary.select("word", "df")
    scored = rows.join(df, "word").groupBy("doc_id").agg(F.round(F.sum(F.col("tf") * F.log(1 + F.lit(n_docs) / F.col("df"))), 6).alias("score"))
    page = scored.orderBy(F.desc("score"), "doc_id").limit(offset + k)
    return page.withColumn("place", F.row_number().over(Window.orderBy(F.desc("score"), "doc_id"))).filter(F.col("place") > offset)


def snippet(docs: DataFrame, word: str, around: int = 3) -> DataFrame:
    """(doc_id, snippet): the words round a document's first occurrence of a word."""
    w = docs.select("doc_id", words(F.col("text")).alias("w"))
    at = F.array_position("w", word.lower()).cast("int")
    first = F.greatest(F.lit(1), at - around)
    return w.filter(at > 0).select("doc_id", F.array_join(F.slice("w", first, at + around - first + 1), " ").alias("snippet"))


def query_cost(ix: BlockIndex, terms: list[str]) -> DataFrame:
    """(term, blocks, scanned, list_postings): postings read in blocks, and of the terms' own lists."""
    asked = ix.spark.createDataFrame([(t, b) for t in terms for b in blocks_of(ix, t)], "term string, block_id int")
    per = ix.manifest().groupBy("block_id").agg(F.sum("n_postings").alias("n"))
    scanned = asked.join(per, "block_id", "left").groupBy("term").agg(F.count(F.lit(1)).alias("blocks"), F.coalesce(F.sum("n"), F.lit(0)).alias("scanned"))
    lists = F.array(*[F.when(_matches(t), F.lit(t)) for t in terms])
    own = ix.fragments.filter(_any(terms)).select(F.explode(F.filter(lists, lambda x: x.isNotNull())).alias("term"), "cf").groupBy("term").agg(F.sum("cf").alias("list_postings"))
    return scanned.join(own, "term", "left").select("term", "blocks", "scanned", F.coalesce("list_postings", F.lit(0)).alias("list_postings"))


# ---- relations and triples as words --------------------------------------------


def relation_words(df: DataFrame, key: str, attributes: list[str]) -> DataFrame:
    """(row_id, word) with a word attribute:value for each attribute of each row."""
    pairs = F.array(*[F.concat(F.lit(f"{a}:"), F.lower(F.col(a).cast("string"))) for a in attributes])
    return df.select(F.col(key).cast("bigint").alias("row_id"), F.explode(F.filter(pairs, lambda x: x.isNotNull())).alias("word"))


def select_rows(rel: DataFrame, terms: list[str]) -> DataFrame:
    """(row_id) of rows with every term, prefixes allowed."""
    bits = reduce(lambda a, b: a.bitwiseOR(b), (F.when(_matches(t), F.lit(1 << k)).otherwise(F.lit(0)) for k, t in enumerate(terms)))
    some = reduce(lambda a, b: a | b, (_matches(t) for t in terms))
    return rel.filter(some).groupBy("row_id").agg(F.bit_or(bits).alias("b")).filter(F.col("b") == (1 << len(terms)) - 1).select("row_id")


def join_rows(left: DataFrame, left_attribute: str, right: DataFrame, right_attribute: str) -> DataFrame:
    """(left_id, right_id) of rows with equal values, from the two attributes' word ranges."""
    value = lambda r, a, n: r.filter(F.col("word").startswith(f"{a}:")).select(F.col("row_id").alias(n), F.substring_index("word", ":", -1).alias("v"))
    return value(left, left_attribute, "left_id").join(value(right, right_attribute, "right_id"), "v").select("left_id", "right_id")


def match_patterns(triples: DataFrame, patterns: list[tuple[str, str, str]]) -> DataFrame:
    """Bindings of variables (names that begin with ?) for which all patterns are triples.

    Patterns are joined from the one with fewest triples on, each next one sharing a variable if
    any does; their counts are taken in one pass."""
    def tests(pattern: tuple[str, str, str]) -> Column:
        return reduce(lambda a, b: a & b, (F.col(c) == t for c, t in zip("spo", pattern, strict=True) if not t.startswith("?")), F.lit(True))

    size = triples.agg(*[F.count_if(tests(p)).alias(f"n{k}") for k, p in enumerate(patterns)]).first()
    names = [{t[1:] for t in p if t.startswith("?")} for p in patterns]
    left, known, out = set(range(len(patterns))), set(), None
    while left:
        now = min(left, key=lambda k: (not names[k] & known if known else False, size[k], k))
        left.remove(now)
        terms: dict[str, str] = {}
        rows = triples.filter(tests(patterns[now]))
        for c, t in zip("spo", patterns[now], strict=True):
            if t.startswith("?"):
                rows = rows.filter(F.col(c) == F.col(terms[t])) if t in terms else rows
                terms.setdefault(t, c)
        rows = rows.select(*[F.col(c).alias(t[1:]) for t, c in terms.items()])
        out = rows if out is None else out.join(rows, sorted(names[now] & known)) if names[now] & known else out.crossJoin(rows)
        known |= names[now]
    return out.distinct()
