"""State that is never overwritten: rows with versions, any past point readable, a pointer to the one in force."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tessella.plans import fixtures as fx
from tessella.registry import query


def as_of(rows: DataFrame, keys: list[str], version: int, branch: list[int] | None = None) -> DataFrame:
    """Of versioned rows (keys, values, version, op) those in force at ``version``; op 'delete' ends a key."""
    seen = rows.where(F.col("version") <= version)
    if branch is not None:
        seen = seen.where(F.col("version").isin(branch))
    last = F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("version")))
    return seen.withColumn("_r", last).where("_r = 1 and op <> 'delete'").drop("_r", "op")


#: Kinds of things that a curator registers, with the columns that say what they are.
KINDS = {
    "site": ("location", "kind"),
    "class": ("attribute", "type"),
    "template": ("member",),
    "dictionary": ("value",),
    "authority": ("key", "value"),
    "synonym": ("narrow", "broad"),
}


@dataclass
class Catalog:
    """Versioned tables under ``path``; every commit is an entry of the history, with its parent."""

    spark: SparkSession
    path: str
    head: int = 0
    next: int = 1
    entries: list[tuple[int, int, str, str]] = field(default_factory=list)
    actors: dict[str, str] = field(default_factory=dict)

    def assign(self, actor: str, role: str) -> None:
        """Roles part what actors may do: curators decide, reviewers answer."""
        if role not in ("curator", "reviewer"):
            raise ValueError(f"no such role: {role}")
        self.actors[actor] = role

    def commit(self, table: str, rows: DataFrame, action: str, actor: str = "", op: str = "put") -> int:
        """Appends rows as a new version; returns its number. Curators only, once roles are assigned."""
        if self.actors and self.actors.get(actor) != "curator":
            raise PermissionError(f"{actor or 'nobody'} is no curator")
        v, self.next = self.next, self.next + 1
        rows.withColumn("version", F.lit(v).cast("long")).withColumn("op", F.lit(op)).write.mode("append").parquet(f"{self.path}/{table}")
        self.entries.append((v, self.head, action, uuid.uuid4().hex))
        self.head = v
        return v

    def register(self, kind: str, name: str, rows: DataFrame, actor: str = "") -> int:
        """A new version of a named thing of a kind: its rows, which must have the kind's columns, replace those it had."""
        if kind not in KINDS:
            raise ValueError(f"no such kind: {kind}")
        if missing := [c for c in KINDS[kind] if c not in rows.columns]:
            raise ValueError(f"a {kind} needs the columns {missing}")
        return self.commit(f"{kind}s", rows.select(F.lit(name).alias("name"), *KINDS[kind]), f"register {kind} {name}", actor)

    def registered(self, kind: str, version: int | None = None) -> DataFrame:
        """(name, columns of the kind) of all things of a kind, each in its last version on the way to ``version``."""
        branch = self.branch(version)
        rows = self.spark.read.parquet(f"{self.path}/{kind}s").where(F.col("version").isin(branch))
        last = rows.groupBy("name").agg(F.max("version").alias("version"))
        return rows.join(last, ["name", "version"]).select("name", *KINDS[kind])

    def branch(self, version: int | None = None) -> list[int]:
        """Versions on the way from the start to ``version`` (the head)."""
        parent, at, out = {v: p for v, p, *_ in self.entries}, self.head if version is None else version, []
        while at:
            out.append(at)
            at = parent[at]
        return out[::-1]

    def read(self, table: str, keys: list[str], version: int | None = None) -> DataFrame:
        v = self.head if version is None else version
        return as_of(self.spark.read.parquet(f"{self.path}/{table}"), keys, v, self.branch(v))

    def snap_to(self, version: int) -> None:
        """Makes a past version the head: a new history entry, nothing is lost."""
        self.entries.append((self.next, version, f"snap to {version}", uuid.uuid4().hex))
        self.head, self.next = self.next, self.next + 1


_CHANGES = f"""SELECT c_custkey, c_acctbal, CAST(1 AS BIGINT) AS version, 'put' AS op FROM ({fx.SNAPSHOT_1}) a
UNION ALL SELECT b.c_custkey, b.c_acctbal, CAST(2 AS BIGINT), 'put' FROM ({fx.SNAPSHOT_2}) b LEFT JOIN ({fx.SNAPSHOT_1}) a ON a.c_custkey = b.c_custkey WHERE a.c_custkey IS NULL OR a.c_acctbal <> b.c_acctbal
UNION ALL SELECT a.c_custkey, a.c_acctbal, CAST(3 AS BIGINT), 'delete' FROM ({fx.SNAPSHOT_1}) a LEFT JOIN ({fx.SNAPSHOT_2}) b ON a.c_custkey = b.c_custkey WHERE b.c_custkey IS NULL"""


@query(
    f"""WITH c AS ({fx.duck(_CHANGES)}) SELECT 2 AS at, c_custkey, c_acctbal FROM c WHERE version <= 2 QUALIFY row_number() OVER (PARTITION BY c_custkey ORDER BY version DESC) = 1
UNION ALL SELECT 3, b.c_custkey, b.c_acctbal FROM ({fx.duck(fx.SNAPSHOT_2)}) b"""
)
def history_as_of(spark: SparkSession, d: str) -> DataFrame:
    c = fx.run(spark, d, _CHANGES)
    at = lambda v: as_of(c, ["c_custkey"], v).select(F.lit(v).alias("at"), "c_custkey", "c_acctbal")
    return at(2).unionAll(at(3))
