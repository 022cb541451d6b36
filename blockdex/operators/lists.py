"""A stored inverted index that is updated in four ways: remerge, lists in place, hybrid, geometric.

Lists are rows (word, doc_id, tf, positions), so no list is ever one row.  Every update writes new folders
and at last a state that names the folders in use; what no state names is not seen.  Each update
returns what it read and wrote, in postings, and its seeks.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import occurrences
from ..scratch import materialise
from .accumulate import inverted_lists
from .build import spread

LIST = "word string, doc_id bigint, tf bigint, positions array<int>"
SLOT = "word string, used bigint, slot bigint, since int"
STRATEGIES = ("remerge", "inplace", "hybrid", "geometric")


def _slot(n):
    """The next power of two."""
    return F.when(n <= 1, n).otherwise(F.pow(F.lit(2), F.length(F.bin(n - 1)))).cast("bigint")


class ListIndex:
    """An inverted index in the folder ``path``.

    ``threshold``: postings from which hybrid keeps a list in place.  ``ratio``: of the capacities of
    geometric's levels; the first level holds ``base`` times ratio postings, base being the first batch."""

    def __init__(self, spark: SparkSession, path: str, strategy: str = "remerge", threshold: int = 100, ratio: int = 3):
        if strategy not in STRATEGIES:
            raise ValueError(f"strategy is one of {STRATEGIES}")
        self.spark, self.path, self.strategy, self.threshold, self.ratio = spark, path, strategy, threshold, ratio
        self.state = {"gen": -1, "short": [], "long": [], "slots": None, "levels": [], "base": 0}

    # -- folders

    def _write(self, rows: DataFrame, tag: str) -> str:
        at = f"{self.path}/{tag}-{self.state['gen'] + 1}"
        rows.select("word", "doc_id", "tf", "positions").repartitionByRange("word").sortWithinPartitions("word", "doc_id").write.mode("overwrite").parquet(at)
        return at

    def _read(self, folders: list[str]) -> DataFrame:
        out = self.spark.createDataFrame([], LIST)
        for f in folders:
            out = out.unionByName(self.spark.read.schema(LIST).parquet(f))
        return out

    def _commit(self, **new) -> None:
        self.state = self.state | new | {"gen": self.state["gen"] + 1}
        self.spark.createDataFrame([(json.dumps(self.state),)], "state string").coalesce(1).write.mode("overwrite").parquet(f"{self.path}/state/gen={self.state['gen']}")

    def load(self) -> ListIndex:
        """Take the last state that was committed."""
        last = self.spark.read.schema("state string, gen int").parquet(f"{self.path}/state").orderBy(F.desc("gen")).first()
        self.state = json.loads(last["state"])
        return self

    # -- reading

    def slots(self) -> DataFrame:
        return self.spark.read.schema(SLOT).parquet(self.state["slots"]) if self.state["slots"] else self.spark.createDataFrame([], SLOT)

    def _long(self) -> DataFrame:
        """Rows of lists kept in place: those written since the list was last moved."""
        out = None
        for gen, folder in self.state["long"]:
            rows = self.spark.read.schema(LIST).parquet(folder).withColumn("gen", F.lit(gen))
            out = rows if out is None else out.unionByName(rows)
        if out is None:
            return self.spark.createDataFrame([], LIST)
        return out.join(self.slots().select("word", "since"), "word").filter("gen >= since").select("word", "doc_id", "tf", "positions")

    def lists(self) -> DataFrame:
        """All lists, as the present state has them."""
        return self._read(self.state["short"]).unionByName(self._long()).unionByName(self._read([f for f, _ in self.state["levels"] if f]))

    # -- updates

    def update(self, docs: DataFrame) -> dict:
        """Add documents (doc_id, text)."""
        new = materialise(inverted_lists(occurrences(spread(docs))), "lists")
        return getattr(self, f"_{self.strategy}")(new)

    def _remerge(self, new: DataFrame) -> dict:
        old = self._read(self.state["short"])
        read = old.agg(F.coalesce(F.sum("tf"), F.lit(0))).first()[0]
        added = new.agg(F.coalesce(F.sum("tf"), F.lit(0))).first()[0]
        self._commit(short=[self._write(old.unionByName(new), "merged")])
        return {"read": read + added, "written": read + added, "seeks": 2}

    def _place(self, new: DataFrame, old_short: DataFrame | None = None) -> tuple[dict, list]:
        """Append rows to lists in place; a list beyond its slot moves as a whole to one of the next power of two.

        ``old_short`` are rows of lists that have just become long: they move here too."""
        gen = self.state["gen"] + 1
        turned = old_short if old_short is not None else self.spark.createDataFrame([], LIST)
        per = new.unionByName(turned).groupBy("word").agg(F.sum("tf").alias("n"))
        both = self.slots().join(per, "word", "full_outer")
        total = F.coalesce("used", F.lit(0)) + F.coalesce("n", F.lit(0))
        move = F.col("used").isNotNull() & F.col("n").isNotNull() & (total > F.col("slot"))
        after = both.select("word", total.alias("total"), F.coalesce("used", F.lit(0)).alias("before"), F.col("n").isNotNull().alias("touched"), F.coalesce(move, F.lit(False)).alias("move"), "slot", "since")
        fresh = F.col("slot").isNull()
        after = after.select("*", F.when(fresh | F.col("move"), _slot(F.col("total"))).otherwise(F.col("slot")).alias("new_slot"), F.when(fresh | F.col("move"), gen).otherwise(F.col("since")).alias("new_since"))
        after = materialise(after, "slots")
        moved = self._long().join(after.filter("move").select("word"), "word", "left_semi")
        folder = self._write(new.unionByName(turned).unionByName(moved), "long")
        at = f"{self.path}/slots-{gen}"
        after.select("word", F.col("total").alias("used"), F.col("new_slot").alias("slot"), F.col("new_since").alias("since")).write.mode("overwrite").parquet(at)
        c = after.agg(F.coalesce(F.sum(F.when(F.col("move"), F.col("before")).otherwise(0)), F.lit(0)).alias("read"), F.coalesce(F.sum(F.col("total") - F.col("before") + F.when(F.col("move"), F.col("before")).otherwise(0)), F.lit(0)).alias("written"), F.coalesce(F.sum(F.when(F.col("move"), 2).when(F.col("touched"), 1).otherwise(0)), F.lit(0)).alias("seeks")).first()
        return c.asDict() | {"slots": at}, [*self.state["long"], [gen, folder]]

    def _inplace(self, new: DataFrame) -> dict:
        done, long = self._place(new)
        self._commit(long=long, slots=done.pop("slots"))
        return done

    def _hybrid(self, new: DataFrame) -> dict:
        old = self._read(self.state["short"])
        known = self.slots().select("word", F.lit(True).alias("is_long"))
        short = materialise(old.unionByName(new.join(known, "word", "left_anti")), "short")
        turned = materialise(short.groupBy("word").agg(F.sum("tf").alias("n")).filter(F.col("n") >= self.threshold).select("word"), "turned")
        read = old.agg(F.coalesce(F.sum("tf"), F.lit(0))).first()[0]
        done, long = self._place(new.join(known, "word", "left_semi"), short.join(turned, "word", "left_semi"))
        kept = short.join(turned, "word", "left_anti")
        folder = self._write(kept, "short")
        written = self._read([folder]).agg(F.coalesce(F.sum("tf"), F.lit(0))).first()[0]
        self._commit(short=[folder], long=long, slots=done.pop("slots"))
        return {"read": done["read"] + read, "written": done["written"] + written, "seeks": done["seeks"] + 2}

    def _geometric(self, new: DataFrame) -> dict:
        """Levels of capacity base * ratio^i; a level beyond its capacity is merged into the next."""
        size = new.agg(F.coalesce(F.sum("tf"), F.lit(0))).first()[0]
        base = self.state["base"] or max(1, size)
        levels = [list(x) for x in self.state["levels"]] or [["", 0]]
        # which levels take part is known from sizes: they are merged in one go
        take, total = 0, size + levels[0][1]
        while total > base * self.ratio ** (take + 1):
            take += 1
            if take == len(levels):
                levels.append(["", 0])
            total += levels[take][1]
        merged = self._read([f for f, _ in levels[: take + 1] if f]).unionByName(new)
        folder = self._write(merged, "level")
        read = sum(n for _, n in levels[: take + 1])
        levels[: take + 1] = [["", 0]] * take + [[folder, total]]
        self._commit(levels=levels, base=base)
        return {"read": read + size, "written": total, "seeks": 2 * (take + 1)}
