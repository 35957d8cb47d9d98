"""Column functions: portable hashes, benefits, similarities and probability models.

Everything an oracle checks is whole-number arithmetic; ``*_sql`` twins give the same expression as text for either engine.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

PRIME = 2_147_483_647
MILLION = 1_000_000


def pair_hash_sql(u: str, v: str, seed: int) -> str:
    """Number in [0, PRIME) that both engines compute alike; no product leaves 64 bits."""
    first = f"(({u} % {PRIME} * 48271 + {v} % {PRIME} * 69621 + {seed * 7919}) % {PRIME})"
    return f"(({first} * {first} + {seed + 40692}) % {PRIME} * 16807 % {PRIME})"


def pair_hash(u: str, v: str, seed: int) -> Column:
    return F.expr(pair_hash_sql(u, v, seed))


def uniform_sql(u: str, v: str, seed: int, below: int = MILLION, div: str = "div") -> str:
    return f"({pair_hash_sql(u, v, seed)} * {below} {div} {PRIME})"


def ideal_sql(match: str) -> str:
    return f"CASE WHEN {match} THEN {MILLION} ELSE 0 END"


def unif_noise_sql(match: str, u: str, v: str, seed: int, div: str = "div") -> str:
    """Edge noise uniform below one half: 1 - noise for matches, noise for others."""
    x = uniform_sql(u, v, seed, MILLION // 2, div)
    return f"CASE WHEN {match} THEN {MILLION} - {x} ELSE {x} END"


def band_noise_sql(match: str, u: str, v: str, seed: int, stray_yes: int, stray_no: int, div: str = "div") -> str:
    """Two bands: matches in 0.7..1 but for ``stray_yes`` in a million, which are uniform below 0.7; non-matches below 0.1 but for
    ``stray_no`` in a million, uniform in 0.1..1."""
    which = uniform_sql(u, v, seed + 1, MILLION, div)
    yes = f"CASE WHEN {which} < {stray_yes} THEN {uniform_sql(u, v, seed, 700_000, div)} ELSE 700000 + {uniform_sql(u, v, seed, 300_000, div)} END"
    no = f"CASE WHEN {which} < {stray_no} THEN 100000 + {uniform_sql(u, v, seed, 900_000, div)} ELSE {uniform_sql(u, v, seed, 100_000, div)} END"
    return f"CASE WHEN {match} THEN {yes} ELSE {no} END"


def noise_sql(kind: str, match: str, u: str, v: str, seed: int, n: int, div: str = "div") -> str:
    if kind == "ideal":
        return ideal_sql(match)
    if kind == "unif":
        return unif_noise_sql(match, u, v, seed, div)
    if kind == "band":  # half of all records' worth of stray matches, log2 n of stray others per record
        return band_noise_sql(match, u, v, seed, 500_000, MILLION * (n.bit_length() - 1) // n, div)
    if kind == "mild":
        return band_noise_sql(match, u, v, seed, 100_000, 2_000, div)
    raise ValueError(kind)


def edge_benefit(size_u: Column | str, size_v: Column | str, ppm: Column | str) -> Column:
    """Expected new matching pairs, in millionths, when two clusters are compared."""
    return F.col(size_u) * F.col(size_v) * F.col(ppm) if isinstance(size_u, str) else size_u * size_v * ppm


def recall_gain(size_u: Column, size_v: Column, matches: int) -> Column:
    return size_u * size_v / F.lit(matches)


def tokens(text: Column) -> Column:
    """Distinct lower-cased words of letters and digits."""
    return F.array_distinct(F.filter(F.split(F.lower(text), "[^a-z0-9]+"), lambda x: x != ""))


def shared_and_all(a: Column, b: Column) -> tuple[Column, Column]:
    both = F.size(F.array_intersect(a, b))
    return both, F.size(a) + F.size(b) - both


def jaccard_ppm(a: Column, b: Column) -> Column:
    both, union = shared_and_all(a, b)
    return F.when(union > 0, F.floor(both.cast("long") * MILLION / union)).otherwise(F.lit(0)).cast("long")


def containment_ppm(a: Column, b: Column) -> Column:
    """Share of a's tokens that b holds."""
    return F.when(F.size(a) > 0, F.floor(F.size(F.array_intersect(a, b)).cast("long") * MILLION / F.size(a))).otherwise(F.lit(0)).cast("long")


def levenshtein_ppm(a: Column, b: Column) -> Column:
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest > 0, F.floor((longest - F.levenshtein(a, b)).cast("long") * MILLION / longest)).otherwise(F.lit(MILLION)).cast("long")


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, e: s + e)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def closeness_ppm(a: Column, b: Column) -> Column:
    """Numeric closeness: 1 - |a - b| / max, at least 0."""
    top = F.greatest(F.abs(a), F.abs(b))
    return F.when(top > 0, F.greatest(F.lit(0.0), MILLION * (1 - F.abs(a - b) / top))).otherwise(F.lit(float(MILLION))).cast("long")


def jaro_of(s: str, t: str) -> float:
    """Jaro similarity of two strings."""
    if s == t:
        return 1.0
    if not s or not t:
        return 0.0
    reach = max(0, max(len(s), len(t)) // 2 - 1)
    used, hit = bytearray(len(t)), []
    for i, c in enumerate(s):
        for j in range(max(0, i - reach), min(len(t), i + reach + 1)):
            if not used[j] and t[j] == c:
                used[j] = 1
                hit.append(c)
                break
    if not hit:
        return 0.0
    m = len(hit)
    moved = sum(x != y for x, y in zip(hit, (c for c, k in zip(t, used, strict=True) if k), strict=True)) // 2
    return (m / len(s) + m / len(t) + (m - moved) / m) / 3


@F.pandas_udf(DoubleType())
def jaro(a: pd.Series, b: pd.Series) -> pd.Series:
    """Jaro similarity; Spark has no built-in for it."""
    return pd.Series([None if x is None or y is None else jaro_of(x, y) for x, y in zip(a, b, strict=True)], dtype="float64")


def register(spark: SparkSession) -> None:
    """SQL surface: benefit_edge(size_u, size_v, ppm), recall_gain(size_u, size_v, matches), jaro(a, b)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION benefit_edge(size_u BIGINT, size_v BIGINT, ppm BIGINT) RETURNS BIGINT RETURN size_u * size_v * ppm")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION recall_gain(size_u BIGINT, size_v BIGINT, matches BIGINT) RETURNS DOUBLE RETURN size_u * size_v / matches")
    spark.udf.register("jaro", jaro)
