"""Tables, entity labels and record profiles.

A gold table is (rec LONG, entity LONG). Profiles are entity-size lists laid over consecutive order keys by arithmetic, so a
record's entity is an expression, not a join.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"unknown table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    """Records from CSV, JSON, ORC, text or Parquet; rows that do not parse keep their text in ``_corrupt_record``."""
    reader = spark.read.format(fmt).options(**{"mode": "PERMISSIVE", **options} if fmt in ("csv", "json") else options)
    return (reader.schema(schema) if schema else reader).load(path)


#: Fixed values: (entity size, number of such entities), the published shapes of the record sets.
PROFILES: dict[str, list[tuple[int, int]]] = {
    "skew": [(50, 3), (20, 20), (5, 70)],
    "equal": [(30, 30)],
    "sparse": [(2, 1071), (3, 5), (1, 16)],
    "dense": [(236, 1), (149, 1), (117, 1), (55, 1), (78, 3), (25, 14), (10, 58), (2, 45), (1, 67)],
    "mini_equal": [(6, 6)],
    "mini_skew": [(8, 1), (5, 2), (3, 4), (1, 18)],
}


def profile_size(name: str) -> int:
    return sum(s * k for s, k in PROFILES[name])


def entity_sql(name: str, rec: str, div: str = "div") -> str:
    """Entity of a record id as a SQL expression: the shape is laid over every block of ids of its size, each block a copy with
    entities of its own; ``div`` is the engine's whole-number division."""
    n, at = profile_size(name), f"({rec} % {profile_size(name)})"
    out, start, base = [], 0, 0
    for size, k in PROFILES[name]:
        out.append(f"WHEN {at} < {start + size * k} THEN {base} + ({at} - {start}) {div} {size}")
        start, base = start + size * k, base + k
    return f"({rec} {div} {n} * {base} + CASE {' '.join(out)} END)"


def run_sql(name: str, rec: str, div: str = "div") -> str:
    """Copy of the shape that a record id belongs to, from 1."""
    return f"({rec} {div} {profile_size(name)} + 1)"


def entity_of(name: str, rec: str) -> Column:
    return F.expr(entity_sql(name, rec)).cast("long")


def profile_gold(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(rec, entity, run) of every order: copies of a shape are the runs of its experiments, the last one cut short by the table."""
    ids = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("rec"))
    return ids.select("rec", entity_of(name, "rec").alias("entity"), F.expr(run_sql(name, "rec")).cast("int").alias("run"))


def profile_pairs(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(u, v, entity_u, entity_v, run): all pairs u < v inside each copy: ids are dense, so pairs are a generated range, not a join."""
    n, orders = profile_size(name), load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("u"))
    top = orders.agg(F.max("u")).first()[0]
    end = F.least(F.expr(f"(u div {n} + 1) * {n} - 1"), F.lit(-1 if top is None else top)).cast("long")
    rows = orders.filter(F.col("u") < end).repartition(max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    rows = rows.select("u", F.explode(F.sequence(F.col("u") + 1, end)).alias("v"))
    return rows.select("u", "v", entity_of(name, "u").alias("entity_u"), entity_of(name, "v").alias("entity_v"), F.expr(run_sql(name, "u")).cast("int").alias("run"))


#: Entity labels read from the given tables: (table, record expression, entity expression); both engines read these.
GOLDS: dict[str, tuple[str, str, str]] = {
    "vec": ("embeddings", "vec_id", "label"),
    "cust": ("orders", "o_orderkey", "o_custkey"),
    "ord": ("lineitem", "l_orderkey * 100000000 + l_partkey * 1000 + l_suppkey * 10 + l_linenumber", "l_orderkey"),
    "user": ("events", "event_id", "user_id"),
    "host": ("pages", "page_id", "host"),
    "conv": ("conversations", "conv_id * 1000 + turn", "conv_id"),
    "nat": ("customer", "c_custkey", "c_nationkey"),
    "name": ("part", "p_partkey", "p_name"),
    "brand": ("part", "p_partkey", "p_brand"),
}
HOST = "regexp_extract(url, '^[a-z]+://([^/]+)', 1)"


def gold_sql(name: str) -> str:
    """(rec, entity) with the entity as text, in either engine."""
    table, rec, entity = GOLDS[name]
    entity = HOST if entity == "host" else entity
    return f"SELECT CAST({rec} AS BIGINT) AS rec, CAST({entity} AS VARCHAR(200)) AS entity FROM {table}"


def gold(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    table, rec, entity = GOLDS[name]
    entity = HOST if entity == "host" else entity
    return load(spark, sf_dir, table).select(F.expr(rec).cast("long").alias("rec"), F.expr(entity).cast("string").alias("entity"))


#: The six-place example; probabilities in hundredths, entities a-c, d-e, f.
PLACES_YES = {"de": 80, "bc": 60, "ac": 54, "ab": 46}
PLACES_NO = {"ad": 84, "df": 81, "ce": 72, "ae": 65, "cd": 59, "ef": 59, "af": 55, "bd": 51, "be": 46, "cf": 45, "bf": 29}
PLACES_ENTITY = {"a": 0, "b": 0, "c": 0, "d": 1, "e": 1, "f": 2}


def places_rows() -> list[tuple[int, int, int, int, int]]:
    """(u, v, ppm, entity_u, entity_v) of the example, records numbered from 0."""
    number = {c: i for i, c in enumerate("abcdef")}
    return [(number[x], number[y], p * 10_000, PLACES_ENTITY[x], PLACES_ENTITY[y]) for (x, y), p in {**PLACES_YES, **PLACES_NO}.items()]


def places(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(places_rows(), "u long, v long, ppm long, entity_u long, entity_v long")


def place_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(u, v, ppm, entity_u, entity_v, component): the example laid over every six supplier keys, each a copy with entities of its own; a
    last copy cut short by the table has the pairs of the records it has."""
    table = [0] * 36
    for u, v, p, *_ in places_rows():
        table[6 * u + v] = p
    rec = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("u")).withColumn("component", F.expr("u div 6"))
    rows = rec.join(rec.withColumnRenamed("u", "v"), "component").filter("u < v")
    entity = lambda x: F.expr(f"component * 3 + element_at(array({', '.join(map(str, PLACES_ENTITY.values()))}), cast({x} % 6 as int) + 1)")
    ppm = F.expr(f"cast(element_at(array({', '.join(map(str, table))}), cast(u % 6 * 6 + v % 6 as int) + 1) as long)")
    return rows.select("u", "v", ppm.alias("ppm"), entity("u").cast("long").alias("entity_u"), entity("v").cast("long").alias("entity_v"), "component")
