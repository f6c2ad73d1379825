"""Sharding by a hierarchical weighted hash tree.

A document descends from the root through region and rack to a shard. At each node every child draws
``-ln(u) / weight`` with ``u`` in (0, 1) hashed from the document and the child's path; the least draw wins, so a
child gets its share of the weight. Draws of a child depend on nothing but itself: a change of a weight moves only
documents into or out of that child, and a change below a region leaves all other regions as they are.

The tree has as many nodes as there are machines, which doesn't follow the data; it becomes part of the expression,
so the assignment is one narrow stage without shuffle, Python or join.

Defined results: a null doc_id gets the shard of the hash of its text, a row without both the shard of the empty key.
Repeated rows go to the same shard. Children of weight 0 get nothing; ties go to the name that sorts first. A tree
without a child of positive weight at some level raises ValueError. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, read

#: region -> (weight, rack -> (weight, shard -> weight))
Tree = dict[str, tuple[float, dict[str, tuple[float, dict[str, float]]]]]
TREE: Tree = {
    "east": (4.0, {"e1": (2.0, {f"e1s{i}": 1.0 for i in range(8)}), "e2": (2.0, {f"e2s{i}": 1.0 for i in range(8)})}),
    "north": (3.0, {"n1": (1.0, {f"n1s{i}": 1.0 for i in range(4)}), "n2": (2.0, {f"n2s{i}": 1.0 + i % 2 for i in range(6)})}),
    "west": (1.0, {"w1": (1.0, {f"w1s{i}": 1.0 for i in range(4)})}),
}
DIGITS = 13


def draw(key: Column, path: str, weight: float) -> Column:
    """-ln(u) / weight with u from 52 bits of the hash of path and key."""
    bits = F.conv(F.substring(F.md5(F.concat(F.lit(path + "|"), key)), 1, DIGITS), 16, 10).cast("double")
    return -F.log((bits + 0.5) / float(16**DIGITS)) / weight


def _choose(key: Column, path: str, weights: dict[str, float]) -> Column:
    names = sorted(n for n, w in weights.items() if w > 0)
    if not names:
        raise ValueError(f"no child of positive weight under {path or 'the root'}")
    if len(names) == 1:
        return F.lit(names[0])
    return F.array_min(F.array(*[F.struct(draw(key, f"{path}/{n}", weights[n]).alias("d"), F.lit(n).alias("n")) for n in names]))["n"]


def _case(column: Column, branches: dict[str, Column]) -> Column:
    out = F.lit(None).cast("string")
    for name, value in branches.items():
        out = F.when(column == name, value).otherwise(out)
    return out


def assign(docs: DataFrame, tree: Tree = TREE) -> DataFrame:
    """(doc_id, region, rack, shard) of every document."""
    rows = id_and_text(docs).select("doc_id", F.coalesce(F.col("doc_id").cast("string"), F.md5("text"), F.lit("")).alias("key"))
    key = F.col("key")
    regions = {r: v for r, v in tree.items() if v[0] > 0}
    racks = {(r, k): v for r, (_, below) in regions.items() for k, v in below.items() if v[0] > 0}
    rows = rows.withColumn("region", _choose(key, "", {r: v[0] for r, v in tree.items()}))
    rows = rows.withColumn("rack", _case(F.col("region"), {r: _choose(key, f"/{r}", {k: v[0] for k, v in below.items()}) for r, (_, below) in regions.items()}))
    at = F.concat_ws("/", "region", "rack")
    rows = rows.withColumn("shard", _case(at, {f"{r}/{k}": _choose(key, f"/{r}/{k}", shards) for (r, k), (_, shards) in racks.items()}))
    return rows.select("doc_id", "region", "rack", "shard")


def load(docs: DataFrame, tree: Tree = TREE) -> DataFrame:
    """Documents by shard against the share of the weights."""
    total = sum(w for w, _ in tree.values())
    share = {}
    for r, (w, below) in tree.items():
        racks = sum(x for x, _ in below.values())
        for k, (x, shards) in below.items():
            for s, y in shards.items():
                share[r, k, s] = w / total * x / racks * y / sum(shards.values()) if w and x else 0.0
    spark = docs.sparkSession
    expected = spark.createDataFrame([(*k, float(v)) for k, v in share.items()], "region string, rack string, shard string, expected double")
    counts = assign(docs, tree).groupBy("region", "rack", "shard").count().withColumnRenamed("count", "n")
    return expected.join(counts, ["region", "rack", "shard"], "left").fillna(0, ["n"])


def op10_sharding(spark, sf_dir: str) -> DataFrame:
    return assign(read(spark, sf_dir, "documents"))


def _choose_sql(path: str, weights: dict[str, float]) -> str:
    names = sorted(n for n, w in weights.items() if w > 0)
    if len(names) == 1:
        return f"'{names[0]}'"
    each = ", ".join(f"{{'d': -ln((('0x' || substr(md5('{path}/{n}|' || key), 1, {DIGITS}))::BIGINT::DOUBLE + 0.5) / {16**DIGITS}.0::DOUBLE) / {weights[n]}::DOUBLE, 'n': '{n}'}}" for n in names)
    return f"list_min([{each}]).n"


def sql(tree: Tree = TREE) -> str:
    rack = " ".join(f"WHEN '{r}' THEN {_choose_sql(f'/{r}', {k: v[0] for k, v in below.items()})}" for r, (w, below) in tree.items() if w > 0)
    shard = " ".join(f"WHEN '{r}/{k}' THEN {_choose_sql(f'/{r}/{k}', s)}" for r, (w, below) in tree.items() if w > 0 for k, (x, s) in below.items() if x > 0)
    return f"""
    WITH k AS (SELECT doc_id, coalesce(doc_id::VARCHAR, md5(text), '') AS key FROM documents),
    r AS (SELECT *, {_choose_sql('', {r: v[0] for r, v in tree.items()})} AS region FROM k),
    c AS (SELECT *, CASE region {rack} END AS rack FROM r)
    SELECT doc_id, region, rack, CASE region || '/' || rack {shard} END AS shard FROM c
    """


SQL = sql()
