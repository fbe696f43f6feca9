"""Query workloads: sampled strings with random edits, by integer arithmetic that any SQL engine repeats exactly."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Multiplier, increment and modulus of a public linear congruential generator.
MULTIPLIER, INCREMENT, MODULUS = 1103515245, 12345, 2147483648


def step(x: Column, salt: int) -> Column:
    """Next state of the generator; operands stay below 2^62."""
    return F.pmod(F.pmod(x, F.lit(MODULUS)) * MULTIPLIER + INCREMENT + salt, F.lit(MODULUS)).cast("long")


def draw(h: Column, n: Column | int) -> Column:
    """A number below n from a state (its low bits are weak and left out)."""
    return F.pmod(F.floor(h / 1024).cast("long"), F.lit(n) if isinstance(n, int) else n).cast("int")


def sample_order(sid: Column, seed: int) -> Column:
    """Pseudo-random order of ids."""
    return step(step(sid, seed), seed + 1)


def edited(s: Column, h: Column, salt: int) -> tuple[Column, Column]:
    """(string after one random edit, next state): insertion, deletion or substitution at a random place with a random letter."""
    h1, h2, h3 = (lambda a: (a, step(a, salt + 1), step(step(a, salt + 1), salt + 2)))(step(h, salt))
    kind = F.when(F.length(s) == 0, F.lit(0)).otherwise(draw(h1, 3))
    room = F.length(s) + F.when(kind == 0, F.lit(1)).otherwise(F.lit(0))
    at = draw(h2, room)
    letter = F.char(F.lit(97) + draw(h3, 26))
    head, tail = F.substring(s, F.lit(1), at), F.substring(s, at + F.when(kind == 0, F.lit(1)).otherwise(F.lit(2)), F.length(s))
    return F.concat(head, F.when(kind == 1, F.lit("")).otherwise(letter), tail), h3


def make(strings: DataFrame, n: int, k_max: int = 3, seed: int = 1, k_fixed: int | None = None) -> DataFrame:
    """(qid, q, k, source_sid): n strings, k edits each, k uniform in 1..k_max or fixed. The sampled ids are those with the smallest pseudo-random order; qid is that order's rank."""
    picked = strings.select("sid", "s", sample_order(F.col("sid"), seed).alias("h")).orderBy("h", "sid").limit(n).coalesce(1)  # keeps the edits out of the limit, which then is a top-k and not a sort of the collection
    k = F.lit(k_fixed) if k_fixed is not None else 1 + draw(step(F.col("h"), seed + 2), k_max)
    out = picked.select(F.col("sid").alias("source_sid"), F.col("s").alias("q"), "h", k.cast("int").alias("k"))
    for e in range(k_fixed if k_fixed is not None else k_max):
        q, h = edited(F.col("q"), F.col("h"), seed + 10 * (e + 1))
        go = F.col("k") > e
        out = out.select("source_sid", "k", F.when(go, q).otherwise(F.col("q")).alias("q"), F.when(go, h).otherwise(F.col("h")).alias("h"))
    return out.select(F.col("source_sid").alias("qid"), "q", "k", "source_sid")


def split(workload: DataFrame, parts: int = 4, seed: int = 5) -> DataFrame:
    """Adds ``split``: W1 (one part in ``parts`` left out) or W2, by the query id."""
    return workload.withColumn("split", F.when(draw(step(F.col("qid"), seed), parts) == 0, "W2").otherwise("W1"))


def take(workload: DataFrame, n: int, seed: int = 6) -> DataFrame:
    """n queries of a workload, in a pseudo-random order of their ids; a smaller choice is part of a larger one."""
    return workload.orderBy(sample_order(F.col("qid"), seed), "qid").limit(n)


def enlarge(strings: DataFrame, copies: int, seed: int = 9) -> DataFrame:
    """The collection and ``copies`` edited versions of every string, with ids above the old ones (sid * (copies + 1) + copy)."""
    out = strings.select((F.col("sid") * (copies + 1)).alias("sid"), "s")
    for c in range(1, copies + 1):
        changed, _ = edited(F.col("s"), sample_order(F.col("sid"), seed + 100 * c), seed)
        out = out.union(strings.select((F.col("sid") * (copies + 1) + c).alias("sid"), changed.alias("s")))
    return out
