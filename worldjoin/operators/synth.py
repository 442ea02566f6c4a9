"""Generated relations with known duplicates: workload W-G, from customers and nations.

Expressions are plain SQL text that Spark and DuckDB both run, so that either engine generates the same rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from worldjoin.runtime import by_cores


@dataclass(frozen=True)
class Profile:
    """dup_pct: customers of 100 that have copies; max_inst: instances of one customer at most; size: customers used (0: all)."""

    dup_pct: int = 10
    max_inst: int = 7
    seed: int = 7
    size: int = 0


DEFAULT = Profile()
WIDE = Profile(50, 21, 11)
LINKAGE = Profile(60, 2, 13)


def _digit(hash_: str, i: int) -> str:
    return f"(instr('0123456789abcdef', substr({hash_}, {i}, 1)) - 1)"


def _letters(hash_: str, i: int, n: int) -> str:
    """Letters of a name: consonants and vowels alternate by position."""
    one = lambda k: f"substr('{'bdfgklmnprstvzhj' if k % 2 == 0 else 'aeiouaeioueaoiea'}', {_digit(hash_, i + k)} + 1, 1)"
    return "concat(" + ", ".join(one(k) for k in range(n)) + ")"


def copies_sql(p: Profile) -> str:
    h = f"md5(concat('{p.seed}:', CAST(c_custkey AS VARCHAR(20))))"
    share = f"({_digit('h', 1)} * 256 + {_digit('h', 2)} * 16 + {_digit('h', 3)}) % 100"
    extra = f"1 + ({_digit('h', 4)} * 16 + {_digit('h', 5)}) % {max(p.max_inst - 1, 1)}"
    size = f"WHERE c_custkey < {p.size}" if p.size else ""
    return f"""SELECT *, CASE WHEN {share} < {p.dup_pct} AND {p.max_inst} > 1 THEN 1 + {extra} ELSE 1 END AS n_inst
    FROM (SELECT c_custkey, c_acctbal, c_mktsegment, n_name, {h} AS h FROM customer JOIN nation ON c_nationkey = n_nationkey {size}) c0"""


#: Columns of an instance from h (customer hash), e (instance hash), k (copy number).
def instance_columns() -> list[tuple[str, str]]:
    given, family = _letters("h", 7, 6), _letters("h", 13, 8)
    kind, at = f"({_digit('e', 1)} % 6)", f"({_digit('e', 2)} % 6 + 1)"
    edited = f"""CASE WHEN k = 0 THEN {family}
      WHEN {kind} = 0 THEN concat(substr({family}, 1, {at} - 1), substr({family}, {at} + 1))
      WHEN {kind} = 1 THEN concat(substr({family}, 1, {at} - 1), substr({family}, {at} + 1, 1), substr({family}, {at}, 1), substr({family}, {at} + 2))
      WHEN {kind} = 2 THEN concat(substr({family}, 1, {at} - 1), 'x', substr({family}, {at} + 1))
      WHEN {kind} = 4 THEN concat({family}, ' jr') WHEN {kind} = 5 AND {_digit('e', 9)} < 4 THEN {given} ELSE {family} END"""
    named = f"CASE WHEN k > 0 AND {kind} = 3 THEN substr({given}, 1, 1) WHEN k > 0 AND {kind} = 5 AND {_digit('e', 9)} < 4 THEN {family} ELSE {given} END"
    return [
        ("instance_id", "CAST(c_custkey * 64 + k AS BIGINT)"),
        ("given", named),
        ("family", edited),
        ("segment", f"CASE WHEN k > 0 AND {_digit('e', 3)} = 0 THEN NULL ELSE c_mktsegment END"),
        ("country", f"CASE WHEN k > 0 AND {_digit('e', 4)} < 3 THEN substr(n_name, 1, 4) ELSE n_name END"),
        ("balance", f"CASE WHEN k > 0 AND {_digit('e', 6)} = 0 THEN NULL WHEN k > 0 AND {_digit('e', 5)} < 4 THEN round(c_acctbal, 0) ELSE c_acctbal END"),
        ("added", f"CAST({_digit('e', 7)} * 16 + {_digit('e', 8)} AS BIGINT)"),
        ("truth_id", "CAST(c_custkey AS BIGINT)"),
    ]


def _instance_hash(p: Profile) -> str:
    return f"md5(concat('{p.seed}:', CAST(c_custkey AS VARCHAR(20)), ':', CAST(k AS VARCHAR(20))))"


def duplicates(spark: SparkSession, sf_dir: str, p: Profile = DEFAULT) -> DataFrame:
    """instance_id, given, family, segment, country, balance, added, truth_id: every customer with its edited copies."""
    customer, nation = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("customer", "nation"))
    base = customer.select("c_custkey", "c_acctbal", "c_mktsegment", "c_nationkey")
    base = (base.where(F.col("c_custkey") < p.size) if p.size else base).join(F.broadcast(nation.select("n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey"))
    h = by_cores(base, "c_custkey").withColumn("h", F.expr(f"md5(concat('{p.seed}:', CAST(c_custkey AS VARCHAR(20))))"))
    count = copies_sql(p).split("CASE WHEN", 1)[1].split(" AS n_inst")[0]
    rows = h.withColumn("k", F.explode(F.sequence(F.lit(0), F.expr(f"CAST(CASE WHEN{count} - 1 AS INT)"))))
    rows = rows.withColumn("e", F.expr(_instance_hash(p)))
    return rows.select(*[F.expr(sql).alias(name) for name, sql in instance_columns()])


def duplicates_sql(p: Profile = DEFAULT) -> str:
    """The same rows as a SELECT over the given views."""
    cols = ", ".join(f"{sql} AS {name}" for name, sql in instance_columns())
    return f"""SELECT {cols} FROM (SELECT *, {_instance_hash(p)} AS e FROM
      (SELECT c1.*, unnest(generate_series(0, n_inst - 1)) AS k FROM ({copies_sql(p)}) c1) c2) c3"""


def orders_of(spark: SparkSession, sf_dir: str, instances: DataFrame) -> DataFrame:
    """orders with instance_id: each order refers to one instance of its customer, chosen by its key."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").where(F.col("o_custkey").isNotNull())
    count = instances.groupBy("truth_id").agg(F.count("*").alias("n"))
    pick = F.expr(f"CAST(o_custkey * 64 + ({_digit('md5(CAST(o_orderkey AS VARCHAR(20)))', 1)} * 16 + {_digit('md5(CAST(o_orderkey AS VARCHAR(20)))', 2)}) % n AS BIGINT)")
    return orders.join(count, F.col("o_custkey") == F.col("truth_id")).select("o_orderkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority", pick.alias("instance_id"))


ORDERS_SQL = f"""SELECT o_orderkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority,
  CAST(o_custkey * 64 + ({_digit('md5(CAST(o_orderkey AS VARCHAR(20)))', 1)} * 16 + {_digit('md5(CAST(o_orderkey AS VARCHAR(20)))', 2)}) % n AS BIGINT) AS instance_id
  FROM orders JOIN (SELECT truth_id, count(*) AS n FROM inst GROUP BY truth_id) t ON o_custkey = truth_id"""
