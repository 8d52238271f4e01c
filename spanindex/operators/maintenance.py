"""A maintained index on disk: journalled changes, freeze, rebuild, replay, swap, purge.

Below its folder stand generations (an index each), journals (a folder of change files each), a ledger of batch ids, and the state, whose newest
version counts.  Changes are rows (seq, op, item_id, lo, hi) with increasing positive seq; they are appended under a batch
id, so committing a batch again changes nothing: its folder in the journal shows it until a rebuild, the ledger ever after.

States: live (changes go to the current journal) -> frozen (they go to a pending journal while the next generation is built) -> live again
on the new generation with the pending journal as its current one.  A crash in between leaves the old generation in
force; ``rebuild`` starts over.  One process at a time changes a folder; any number may read it.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import store
from .index import HITS, Index, build, open_index


@dataclass(frozen=True)
class Policy:
    """When a rebuild is due: journal rows, their share of all intervals, or the time a probe query takes."""

    max_rows: int = 1_000_000
    max_ratio: float = 0.25
    max_ms: float | None = None


class Maintained:
    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")
        self.files = store.Files(spark, self.path)

    @classmethod
    def create(cls, iv: DataFrame, path: str | None = None, **options) -> Maintained:
        spark = iv.sparkSession
        me = cls(spark, path or store.fresh_path(spark, "maintained"))
        build(iv, f"{me.path}/generation-0", **options)
        schema = iv.select(*HITS).schema
        me.files.put_json("state.json", {"generation": 0, "state": "live", "journal": "journal-0", "pending": None, "types": [f.dataType.simpleString() for f in schema.fields]})
        return me

    @property
    def state(self) -> dict:
        return self.files.get_json("state.json")

    def _schema(self) -> str:
        return "seq bigint, op string, " + ", ".join(f"{c} {t}" for c, t in zip(HITS, self.state["types"], strict=True))

    def _journal(self, name: str | None) -> DataFrame | None:
        # a batch counts once it is whole
        found = [f"{self.path}/{name}/{b}" for b in self.files.names(name) if self.files.exists(f"{name}/{b}/_SUCCESS")] if name else []
        return self.spark.read.schema(self._schema()).parquet(*found) if found else None

    def known(self, batch: str) -> bool:
        """Whether a batch has been committed, in whichever generation."""
        s = self.state
        return self.files.exists(f"ledger/{batch}") or any(self.files.exists(f"{j}/{batch}/_SUCCESS") for j in (s["journal"], s["pending"]) if j)

    def apply(self, ops: DataFrame, batch: str) -> bool:
        """Appends a batch of changes; False if that batch is there already."""
        if not batch or "/" in batch or batch[0] in "._":
            raise ValueError(f"not usable as a batch id: {batch!r}")
        s = self.state
        folder = s["pending"] if s["state"] == "frozen" else s["journal"]
        if self.known(batch):
            return False
        columns = [F.col("seq").cast("bigint"), F.col("op").cast("string"), *[F.col(c).cast(t) for c, t in zip(HITS, s["types"], strict=True)]]
        ops.select(*columns).write.mode("overwrite").parquet(f"{self.path}/{folder}/{batch}")
        return True

    def insert(self, iv: DataFrame, seq: int, batch: str) -> bool:
        return self.apply(iv.select(F.lit(seq).alias("seq"), F.lit("+").alias("op"), *HITS), batch)

    def delete(self, iv: DataFrame, seq: int, batch: str) -> bool:
        return self.apply(iv.select(F.lit(seq).alias("seq"), F.lit("-").alias("op"), *HITS), batch)

    def update(self, old_new: DataFrame, seq: int, batch: str) -> bool:
        """Rows (item_id, lo, hi, new_lo, new_hi): the new interval is inserted, then the old one deleted, in one commit."""
        moved = old_new.where("lo != new_lo OR hi != new_hi")
        new = moved.select(F.lit(seq).alias("seq"), F.lit("+").alias("op"), "item_id", F.col("new_lo").alias("lo"), F.col("new_hi").alias("hi"))
        return self.apply(new.union(moved.select(F.lit(seq + 1).alias("seq"), F.lit("-").alias("op"), *HITS)), batch)

    def index(self) -> Index:
        s = self.state
        return open_index(self.spark, f"{self.path}/generation-{s['generation']}").with_changes(self._journal(s["journal"]), self._journal(s["pending"]))

    def due(self, policy: Policy, probe=None) -> bool:
        journal = self._journal(self.state["journal"])
        rows = journal.count() if journal is not None else 0
        base = self.index().boundary.where("side = 'R'").count()
        if rows > policy.max_rows or rows > policy.max_ratio * max(1, base):
            return True
        if policy.max_ms is None or probe is None:
            return False
        began = time.perf_counter()
        self.index().stab(probe).write.format("noop").mode("overwrite").save()
        return (time.perf_counter() - began) * 1000 > policy.max_ms

    def freeze(self) -> None:
        s = self.state
        if s["state"] == "live":
            self.files.put_json("state.json", s | {"state": "frozen", "pending": f"journal-{s['generation'] + 1}"})

    def build_next(self) -> str:
        """The next generation, from the boundary tier with all changes before the freeze."""
        s = self.state
        frozen = open_index(self.spark, f"{self.path}/generation-{s['generation']}").with_changes(self._journal(s["journal"]))
        path = f"{self.path}/generation-{s['generation'] + 1}"
        build(frozen.current(), path, **frozen.options)
        return path

    def swap(self) -> None:
        """Publishes the next generation; changes that arrived meanwhile keep their numbers and become its journal."""
        s = self.state
        # before the journal can be purged its batches are in the ledger; to note them twice does no harm
        for batch in self.files.names(s["journal"]):
            if self.files.exists(f"{s['journal']}/{batch}/_SUCCESS"):
                self.files.touch(f"ledger/{batch}")
        self.files.put_json("state.json", s | {"generation": s["generation"] + 1, "state": "live", "journal": s["pending"], "pending": None})

    def purge(self) -> None:
        s = self.state
        for name in self.files.names("."):
            kind, _, number = name.partition("-")
            if kind in ("generation", "journal") and number.isdigit() and int(number) < s["generation"] and name not in (s["journal"], s["pending"]):
                self.files.delete(name)

    def rebuild(self) -> None:
        self.freeze()
        self.build_next()
        self.swap()
        self.purge()


def compact(index: Index, path: str) -> DataFrame:
    """The boundary tier with all changes applied, merged in sorted files."""
    from . import tree

    return store.write_sorted(tree.boundary(index.current()), path, ["key", "other"], partition_by="side").select("side", "key", "item_id", "other")
