"""Mixing sources to target weights by proportionate-fair scheduling.

Each source's documents are cut into blocks. Weights are taken exactly, as decimals or fractions: of a source with weight w of
W in all, block k may run from floor(kW/w) and must have run by ceil((k+1)W/w); earliest deadline first meets all
of these windows, so a source is never a whole block away from its target, however many blocks there are. In whole numbers
without a common factor the weights add up to a cycle, after which the schedule repeats: at most one cycle is worked out on
the driver, and every block finds its slot by arithmetic. As soon as a source runs out, a new phase with the remaining sources begins.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgrid.llm.common import bounded_join, cut, ranked


def whole_weights(weights: dict[str, float]) -> dict[str, int]:
    """The weights in exact proportion as whole numbers without a common factor; a float counts as the decimal that it is printed as."""
    exact = {s: Fraction(str(w)) for s, w in weights.items()}
    scale = math.lcm(*(x.denominator for x in exact.values()))
    whole = {s: int(x * scale) for s, x in exact.items()}
    common = math.gcd(*whole.values())
    return {s: w // common for s, w in whole.items()}


def edf(share: dict[str, int]) -> Iterator[tuple[str, int, int, int]]:
    """(source, k, release, deadline) slot by slot, without end. Ties in deadline go by name."""
    q = sum(share.values())
    coming = [(0, s, 0) for s in share]
    heapq.heapify(coming)
    ready: list[tuple[int, str, int, int]] = []
    slot = 0
    while True:
        while coming and coming[0][0] <= slot:
            release, s, k = heapq.heappop(coming)
            heapq.heappush(ready, (-((k + 1) * q // -share[s]), s, k, release))
            heapq.heappush(coming, ((k + 1) * q // share[s], s, k + 1))
        if not ready:
            raise AssertionError("no block is released: the shares don't fill the cycle")
        deadline, s, k, release = heapq.heappop(ready)
        if deadline <= slot:
            raise AssertionError("a deadline was missed")
        yield s, k, release, deadline
        slot += 1


def edf_cycle(share: dict[str, int]) -> list[tuple[str, int, int, int]]:
    """One cycle: (source, k, release, deadline) by slot."""
    return [x for x, _ in zip(edf(share), range(sum(share.values())), strict=False)]


def schedule(blocks: dict[str, int], weights: dict[str, float]) -> list[tuple]:
    """Rows (source, phase, first_block, end_block, share, cycle_slots, slot_base, offsets, releases, deadlines).

    A phase ends with the last block of the source that runs out first; only its first cycle, or less if it ends before, is worked out.
    """
    left, done, rows, base, phase = {s: n for s, n in blocks.items() if n}, dict.fromkeys(blocks, 0), [], 0, 0
    while left:
        share = whole_weights({s: weights[s] for s in left})
        q, full = sum(share.values()), min(left[s] // share[s] for s in left)
        rest = {s: left[s] - full * share[s] for s in left}
        at: dict[str, list[tuple[int, int, int]]] = {s: [] for s in left}
        used = 0 if min(rest.values()) == 0 else None  # slots of the cycle that the phase ends in
        for slot, (s, k, release, deadline) in enumerate(edf(share)):
            if slot == q or (used is not None and not full):
                break
            at[s].append((slot, release, deadline))
            if used is None and k + 1 == rest[s]:
                used = slot + 1
        for s in left:
            n = full * share[s] + sum(x[0] < used for x in at[s])
            if n:
                turn = (share[s], q) if full else (n, 0)
                rows.append((s, phase, done[s], done[s] + n, *turn, base, [x[0] for x in at[s]], [x[1] for x in at[s]], [x[2] for x in at[s]]))
            done[s] += n
            left[s] -= n
        left = {s: n for s, n in left.items() if n}
        base, phase = base + full * q + used, phase + 1
    return rows


def _placed(docs: DataFrame, weights: dict[str | None, float] | None = None, block_rows: int = 64, max_sources: int = 4000) -> DataFrame:
    """The rows of ``docs`` with block, release, deadline, phase, slot and slot_row."""
    spark = docs.sparkSession
    base = docs.withColumn("mix_key", F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("-")))
    counts = base.groupBy("mix_key").agg(F.count(F.lit(1)).alias("n")).limit(max_sources + 1).collect()
    if len(counts) > max_sources:
        raise ValueError(f"more than {max_sources} sources; group them first")
    named = {("-" if s is None else f"={s}"): w for s, w in weights.items()} if weights else {r["mix_key"]: 1.0 for r in counts}
    if unknown := [r["mix_key"] for r in counts if named.get(r["mix_key"], 0) <= 0]:
        raise ValueError(f"no target weight for source {unknown[0][1:] or None}")
    plan = schedule({r["mix_key"]: -(-r["n"] // block_rows) for r in counts}, named)
    schema = "plan_key string, plan_phase int, first_block long, end_block long, share long, q long, slot_base long, offsets array<long>, releases array<long>, deadlines array<long>"
    table = F.broadcast(spark.createDataFrame(plan, schema))
    rows = ranked(base, ["mix_key"], ["doc_id"], "mix_rank")
    block = F.floor(F.col("mix_rank") / block_rows)
    rows = rows.withColumn("mix_block", block).withColumn("mix_row", (F.col("mix_rank") % block_rows).cast("int"))
    met = rows.join(table, (F.col("mix_key") == F.col("plan_key")) & (F.col("mix_block") >= F.col("first_block")) & (F.col("mix_block") < F.col("end_block")))
    since = F.col("mix_block") - F.col("first_block")
    turn, k = F.floor(since / F.col("share")), (since % F.col("share")).cast("int")
    start = F.col("slot_base") + turn * F.col("q")
    slot = start + F.get("offsets", k)
    new = [F.col("mix_block").alias("block"), (start + F.get("releases", k)).alias("release"), (start + F.get("deadlines", k)).alias("deadline"), F.col("plan_phase").alias("phase"), slot.alias("slot"), F.col("mix_row").alias("slot_row")]
    return met.select(*[met[c] for c in docs.columns], *new)


def mix_sources(docs: DataFrame, weights: dict[str | None, float] | None = None, **options) -> DataFrame:
    """One row per row of ``docs``: doc_id, source, block, release, deadline, phase, slot, slot_row.

    Order by (slot, slot_row) to read the mixture. ``weights`` maps source to target weight
    (default: equal; a source that it doesn't name raises ValueError). Null source: a source of
    its own. Null doc_id and repeated rows: placed like others. Empty table: no rows.
    In every phase a source stays less than a block away from its exact share of the slots so far. The driver holds one row per source and
    phase with at most a cycle of slots (where weights make it longer than the phase, the phase's blocks); more than ``max_sources`` raise ValueError.
    """
    return _placed(docs.select("doc_id", "source"), weights, **options)


def in_mixed_order(docs: DataFrame, weights: dict[str | None, float] | None = None, **options) -> DataFrame:
    """The rows and columns of ``docs``, laid out in the order of the mixture (range-partitioned and sorted by slot).

    Places are worked out on doc_id and source alone, so that whole rows are shuffled once. Rows that repeat a doc_id stand together.
    """
    placed = mix_sources(docs, weights, **options).groupBy(F.xxhash64("doc_id").alias("__mix_key")).agg(F.min(F.struct("slot", "slot_row")).alias("__mix_at"))
    held = docs.withColumn("__mix_key", F.xxhash64("doc_id"))
    held = bounded_join(held, cut(placed, "mixed"), ["__mix_key"], "left", 24)
    return held.repartitionByRange("__mix_at").sortWithinPartitions("__mix_at").select(*docs.columns)


def op6_pfair_mix(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mix_sources(docs)
