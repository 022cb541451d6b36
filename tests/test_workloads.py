import duckdb
from test_queries import rows

from blockdex.queries import ORACLES, QUERIES


def _documents(spark, path):
    """Odd rows: a null id, negative and long ids, null and empty texts, positions of four digits."""
    texts = ["the the fox " * 400, None, "", "Über été a-b", "w " * 30, *(" ".join(f"w{(i * i + j) % 97}" for j in range(i % 53)) for i in range(60))]
    ids = [None, -12, 0, 1 << 62, 7, *range(10, 70)]
    spark.createDataFrame([(d, t, len(t or "")) for d, t in zip(ids, texts, strict=True)], "doc_id bigint, text string, n_chars bigint").write.parquet(f"{path}/documents.parquet")
    con = duckdb.connect()
    con.sql(f"create view documents as select * from '{path}/documents.parquet/*.parquet'")
    return con


def test_random_splits_equal_their_sql_on_odd_rows(spark, tmp_path):
    con = _documents(spark, tmp_path)
    got = rows(QUERIES["w03_random_splits"](spark, str(tmp_path)).toPandas())
    assert len(got) > 20 and got == rows(con.sql(ORACLES["w03_random_splits"]).df())


def test_counts_of_all_rates_are_those_of_sampled_rows(spark):
    from blockdex import workloads
    from blockdex.functions.text import hash60, occurrences
    from pyspark.sql import functions as F

    docs = spark.createDataFrame([(d, " ".join(f"w{(d * j) % 41}" for j in range(d % 200))) for d in range(90, 400)], "doc_id bigint, text string")
    rates, occ = (0.12, 0.0625, 1.0), occurrences(docs)
    want = None
    for r in rates:
        for s in range(3):
            one = occ.filter(F.pmod(hash60(str(s), F.col("doc_id"), F.col("pos")), F.lit(1_000_000)) < round(r * 1_000_000)).select(F.lit(r).alias("rate"), F.lit(s).alias("seed"), "word")
            want = one if want is None else want.unionByName(one)
    counted = lambda df, n: {tuple(x) for x in df.groupBy("rate", "seed", "word").agg(n).collect()}
    assert counted(workloads.random_counts(docs, rates, 3), F.sum("cf")) == counted(want, F.count(F.lit(1)))
