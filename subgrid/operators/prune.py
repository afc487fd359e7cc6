"""Coverage of subspaces and the description-length cut between selected and pruned ones."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def coverage(units: DataFrame) -> DataFrame:
    """(k, subspace, n_units, coverage, rank) of every subspace that holds units; rank by coverage, then subspace."""
    own = units.groupBy("k", "subspace").agg(F.count(F.lit(1)).alias("n_units"), F.sum("n").alias("coverage"))
    return own.withColumn("rank", F.row_number().over(Window.partitionBy("k").orderBy(F.desc("coverage"), "subspace")))


def bits(z: float, reading: str = "zero") -> float:
    """Bits of a number: log2(z), 0 below 1 (``zero``), or log2(1 + z) (``plus1``)."""
    if reading == "plus1":
        return math.log2(1 + z)
    return math.log2(z) if z >= 1 else 0.0


def in_units(values: list[int], n_rows: int, unit: str) -> list[int]:
    """Coverages as counts or as whole percent of all rows."""
    if unit == "count":
        return values
    if unit != "percent":
        raise ValueError(f"prune_units {unit}")
    return [100 * v // n_rows if n_rows else 0 for v in values]


def code_lengths(values: list[int], reading: str = "zero") -> list[tuple[int, int, int, float]]:
    """(i, mean kept, mean pruned, code length) for keeping the first i of the falling ``values``, 1 <= i < n."""
    n, total, kept, out = len(values), sum(values), 0, []
    for i in range(1, n):
        kept += values[i - 1]
        a, b = -(-kept // i), -(-(total - kept) // (n - i))
        length = bits(a, reading) + bits(b, reading) + sum(bits(abs(v - a), reading) for v in values[:i]) + sum(bits(abs(v - b), reading) for v in values[i:])
        out.append((i, a, b, round(length, 6)))
    return out


def best_cut(values: list[int], reading: str = "zero") -> int:
    """How many subspaces to keep: the shortest code; of equal ones the largest i. One or none are all kept."""
    rows = code_lengths(values, reading)
    return max(rows, key=lambda r: (-r[3], r[0]))[0] if rows else len(values)


def mdl_cut(covered: DataFrame, reading: str = "zero") -> DataFrame:
    """(k, i, mu_selected, mu_pruned, code_length, chosen) as a DataFrame: cumulative sums, then a triangular join."""
    by_k = Window.partitionBy("k").orderBy("i")
    whole = Window.partitionBy("k")
    base = covered.select("k", F.col("rank").alias("i"), F.col("coverage").alias("x"))
    sums = base.withColumn("head", F.sum("x").over(by_k.rowsBetween(Window.unboundedPreceding, 0))).withColumn("total", F.sum("x").over(whole)).withColumn("n", F.count(F.lit(1)).over(whole))
    cuts = sums.where(F.col("i") < F.col("n")).select("k", "i", F.expr("(head + i - 1) div i").alias("mu_selected"), F.expr("(total - head + n - i - 1) div (n - i)").alias("mu_pruned"))

    def b(z):
        return F.log2(z + 1.0) if reading == "plus1" else F.when(z >= 1, F.log2(z.cast("double"))).otherwise(F.lit(0.0))

    each = cuts.join(base.select("k", F.col("i").alias("j"), "x"), "k")
    part = F.when(F.col("j") <= F.col("i"), b(F.abs(F.col("x") - F.col("mu_selected")))).otherwise(b(F.abs(F.col("x") - F.col("mu_pruned"))))
    lengths = each.groupBy("k", "i", "mu_selected", "mu_pruned").agg(F.sum(part).alias("parts"))
    lengths = lengths.select("k", "i", "mu_selected", "mu_pruned", F.round(F.col("parts") + b(F.col("mu_selected")) + b(F.col("mu_pruned")), 6).alias("code_length"))
    best = F.row_number().over(whole.orderBy("code_length", F.desc("i")))
    return lengths.withColumn("chosen", best == 1)


def selected(covered: DataFrame, cuts: DataFrame) -> DataFrame:
    """``covered`` with ``selected``: rank up to the chosen cut, or everything where there is no cut."""
    chosen = cuts.where("chosen").select("k", F.col("i").alias("cut"))
    return covered.join(F.broadcast(chosen), "k", "left").withColumn("selected", F.col("cut").isNull() | (F.col("rank") <= F.col("cut"))).drop("cut")
