"""Mixing sources to target weights by Pfair scheduling.

Each source is cut into blocks of equal size. Block j of a source with weight a/Q may not start before slot floor(j Q / a)
and must end by slot ceil((j + 1) Q / a); earliest deadline first then runs one block a slot, and every source stays
within one block of its share at any time. a and Q are whole numbers in the exact proportions of the given weights, nothing
is rounded. The schedule repeats after Q slots, and a block's slot in a later period follows from its number by arithmetic.
Weights without a small common denominator have no period shorter than the input: then the driver schedules every block,
a million of them or so by default, as blocks grow with the table.
When a source runs out, a new phase begins with the weights of those that are left, so that all rows are kept.

The place of a row in its source is exact and needs no task that holds a whole source: rows are dealt by (source, slice
of the hash), ranked inside, and the slices' counts give offsets.

Edge cases: a null source is a source of its own; a source without a weight gets the least weight given (or 1); sources
of weight 0 come when all others have ended; repeated rows and null ids take places of their own; an empty table gives an empty
result; the last block of a source may be short; columns of any name stay as they are; texts are moved, never read.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator, Mapping
from fractions import Fraction

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperladder.llm.common import partitions_for, settle

#: Least number of slots of a period; the period is a multiple of the weights' common denominator.
PERIOD = 2520
#: Stands for a null source.
NO_SOURCE = "\0none"
#: Rows of a slice of a source.
SLICE_ROWS = 4_000
#: Rows of a block at least, and blocks that the driver schedules, about: larger tables get larger blocks.
BLOCK_ROWS, BLOCKS = 16, 1_000_000


def rows_of_block(rows: int) -> int:
    """The default size of a block, so that the driver's work has a bound whatever the table."""
    return max(BLOCK_ROWS, -(-rows // BLOCKS))


def whole_parts(weights: Mapping, period: int = PERIOD) -> dict:
    """Weights as whole numbers in exactly their proportions, with a sum of ``period`` at least. Without any weight above 0 all are equal."""
    exact = {s: Fraction(w) for s, w in weights.items()}
    if any(w < 0 for w in exact.values()):
        raise ValueError("a weight is below 0")
    if not any(exact.values()):
        exact = dict.fromkeys(exact, Fraction(1))
    whole = math.lcm(*(w.denominator for w in exact.values()))
    parts = {s: int(w * whole) for s, w in exact.items() if w}
    common = math.gcd(*parts.values())
    parts = {s: n // common for s, n in parts.items()}
    times = -(-period // sum(parts.values()))
    return {s: n * times for s, n in parts.items()}


def slots(parts: Mapping) -> Iterator[tuple]:
    """(source, release, deadline) of each slot of one period, by earliest deadline first among the blocks released."""
    period = sum(parts.values())
    names = sorted(parts, key=str)
    waiting = [(0, n, 0) for n in range(len(names))]  # (release, source, block)
    heapq.heapify(waiting)
    ready: list[tuple[int, int, int, int]] = []
    slot = 0
    while slot < period:
        while waiting and waiting[0][0] <= slot:
            release, n, j = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(j + 1) * period // parts[names[n]]), n, j, release))
        if not ready:
            raise AssertionError("weights below one leave a slot without a block")
        deadline, n, j, release = heapq.heappop(ready)
        yield names[n], release, deadline
        if j + 1 < parts[names[n]]:
            heapq.heappush(waiting, ((j + 1) * period // parts[names[n]], n, j + 1))
        slot += 1


def period_schedule(parts: Mapping) -> list:
    """The source of each slot of one period."""
    return [s for s, _, _ in slots(parts)]


def phases(blocks: Mapping, weights: Mapping, period: int = PERIOD) -> list[dict]:
    """The plan: for each phase its first slot, schedule, and each source's first block; one phase for each source that ends.

    ``places`` has (slot, release, deadline) of each source's blocks in one period, or up to the end of a phase that is shorter.
    """
    out, start, used = [], 0, dict.fromkeys(blocks, 0)
    left = {s: n for s, n in blocks.items() if n}
    while left:
        parts = whole_parts({s: weights[s] for s in left}, period)
        places: dict = {s: [] for s in parts}
        for slot, (s, release, deadline) in enumerate(slots(parts)):
            places[s].append((slot, release, deadline))
            if len(places[s]) == left[s]:
                size, length, done = slot + 1, slot + 1, {s: len(x) for s, x in places.items()}
                break
        else:
            # slot after the last block of each source, if this phase went on for ever
            size = sum(parts.values())
            length = min((left[s] - 1) // n * size + places[s][(left[s] - 1) % n][0] + 1 for s, n in parts.items())
            whole, rest = divmod(length, size)
            done = {s: whole * n + sum(1 for p, _, _ in places[s] if p < rest) for s, n in parts.items()}
        places = {s: x for s, x in places.items() if done[s]}
        out.append({"start": start, "period": size, "length": length, "places": places, "first": {s: used[s] for s in places}, "done": done})
        for s, n in done.items():
            used[s] += n
            left[s] -= n
            if not left[s]:
                del left[s]
        start += length
    return out


def tempered(counts: Mapping, power: float = 0.7) -> dict:
    """Target weights from sizes: sizes to a power below one lift small sources."""
    return {s: max(n, 1) ** power for s, n in counts.items()}


def _sliced(rows: DataFrame, id_col: str, source_col: str, slices: int, seed: int = 11) -> DataFrame:
    """Adds ``_h``, a hash of the id, ``_source`` (no nulls) and ``_slice``, some of its bits."""
    hashed = rows.withColumn("_h", F.xxhash64(F.col(id_col).cast("long"), F.lit(seed))).withColumn("_source", F.coalesce(F.col(source_col).cast("string"), F.lit(NO_SOURCE)))
    return hashed.withColumn("_slice", F.pmod(F.shiftrightunsigned("_h", 24), F.lit(slices)).cast("int"))


def _offsets(sliced: DataFrame) -> DataFrame:
    """(_source, _slice, n, off): rows of each slice, and rows of its source in the slices before it."""
    counts = sliced.groupBy("_source", "_slice").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("_source").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    return counts.withColumn("off", F.coalesce(F.sum("n").over(before), F.lit(0)))


def _block_slots(spark, counts: Mapping, weights: Mapping | None, block_rows: int, period: int) -> DataFrame:
    """(source, block, phase, slot, release, deadline, before) of every block; ``before``: rows in the mixture in front of it."""
    given = {(NO_SOURCE if s is None else s): w for s, w in weights.items()} if weights else tempered(counts)
    least = min(given.values(), default=1)
    target = {s: given.get(s, least) for s in counts}
    blocks = {s: -(-n // block_rows) for s, n in counts.items()}
    plan = phases(blocks, target, period)
    rows, short, last = [], [], {}
    for number, p in enumerate(plan):
        for s, places in p["places"].items():
            last[s] = p
            rows.extend((number, s, j, *place) for j, place in enumerate(places))
    for s, n in counts.items():  # the slot and the missing rows of each source's short last block
        if n % block_rows:
            p, j = last[s], blocks[s] - 1 - last[s]["first"][s]
            slot = p["start"] + j // len(p["places"][s]) * p["period"] + p["places"][s][j % len(p["places"][s])][0]
            short.append((slot, block_rows - n % block_rows))
    table = spark.createDataFrame(rows, "phase int, source string, step int, place_slot long, place_release long, place_deadline long")
    limits = spark.createDataFrame(
        [(s, i, p["first"][s], p["first"][s] + p["done"][s], len(x), p["period"], p["start"]) for i, p in enumerate(plan) for s, x in p["places"].items()],
        "source string, phase int, from_block long, to_block long, parts long, period long, start long",
    )
    missing = spark.createDataFrame([(short,)], "short array<struct<at:long,n:long>>")  # at most one for each source
    # the phase and the place in it are found once for each block; rows then join their block
    each = spark.createDataFrame(list(blocks.items()), "source string, n long").select("source", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("block"))
    each = each.join(limits, "source").where("block >= from_block and block < to_block")
    index = F.col("block") - F.col("from_block")
    each = each.withColumn("step", F.pmod(index, F.col("parts")).cast("int")).withColumn("turn", F.floor(index / F.col("parts")))
    each = each.join(table, ["source", "phase", "step"]).crossJoin(F.broadcast(missing))
    begin = F.col("start") + F.col("turn") * F.col("period")
    each = each.select("source", "block", "phase", *[(begin + F.col(f"place_{x}")).cast("long").alias(x) for x in ("slot", "release", "deadline")], "short")
    gone = F.aggregate(F.filter("short", lambda x: x["at"] < F.col("slot")), F.lit(0).cast("long"), lambda n, x: n + x["n"])
    return each.withColumn("before", (F.col("slot") * block_rows - gone).cast("long")).drop("short")


def _counts(offsets: DataFrame) -> dict:
    """Rows of each source: one entry for each, as the weights have."""
    return {r["_source"]: r["n"] for r in offsets.groupBy("_source").agg(F.sum("n").alias("n")).collect()}


def mix(docs: DataFrame, weights: Mapping | None = None, block_rows: int | None = None, period: int = PERIOD, id_col: str = "doc_id", source_col: str = "source") -> DataFrame:
    """doc_id, source, place (in its source), block, phase, slot, position (in the mixture, without gaps), release, deadline.

    ``weights`` maps sources to target weights; without it, counts to the power 0.7. ``block_rows`` is by default ``rows_of_block``.
    """
    keys = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).alias("source"))
    sliced = _sliced(keys, "doc_id", "source", partitions_for(keys.count(), SLICE_ROWS, 1)).select("doc_id", "_source", "_slice", "_h")
    offsets = settle(_offsets(sliced), "offsets")
    counts = _counts(offsets)
    block_rows = block_rows or rows_of_block(sum(counts.values()))
    each = _block_slots(docs.sparkSession, counts, weights, block_rows, period)
    ranked = sliced.withColumn("_rank", F.row_number().over(Window.partitionBy("_source", "_slice").orderBy("_h", "doc_id")))
    placed = ranked.join(offsets, ["_source", "_slice"]).select("doc_id", F.col("_source").alias("source"), (F.col("off") + F.col("_rank") - 1).alias("place"))
    out = placed.withColumn("block", F.floor(F.col("place") / block_rows)).join(each, ["source", "block"])
    out = out.withColumn("position", F.col("before") + F.pmod(F.col("place"), F.lit(block_rows)))
    return out.select("doc_id", F.nullif("source", F.lit(NO_SOURCE)).alias("source"), "place", "block", "phase", "slot", F.col("position").cast("long").alias("position"), "release", "deadline")


def mixed(docs: DataFrame, weights: Mapping | None = None, block_rows: int | None = None, id_col: str = "doc_id", source_col: str = "source") -> DataFrame:
    """The rows of ``docs`` in the order of the mixture (ranges of positions, sorted inside), with their own columns.

    Whole rows move twice: to their slice, where they find their place and the slots of the slice's few blocks, and to their range
    of the mixture.
    """
    total = docs.count()
    if not total:
        return docs
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    # repeated ids are ranked by what is in the row: a task that runs twice ranks them alike
    whole = F.xxhash64(*[F.to_json(F.struct(F.col(f"`{f.name}`"))) if "map<" in f.dataType.simpleString() else F.col(f"`{f.name}`") for f in docs.schema])
    slices, parts = partitions_for(total, SLICE_ROWS, 1), partitions_for(total, 5 * SLICE_ROWS, 8)
    offsets = settle(_offsets(_sliced(docs.select(F.col(f"`{id_col}`").alias("_id"), F.col(f"`{source_col}`").alias("_of")), "_id", "_of", slices)), "offsets")
    counts = _counts(offsets)
    block_rows = block_rows or rows_of_block(total)
    each = _block_slots(docs.sparkSession, counts, weights, block_rows, PERIOD)
    spans = offsets.withColumn("block", F.explode(F.sequence(F.floor(F.col("off") / block_rows), F.floor((F.col("off") + F.col("n") - 1) / block_rows))))
    spans = spans.join(each.select(F.col("source").alias("_source"), "block", "before"), ["_source", "block"])
    spans = spans.groupBy("_source", "_slice", "off").agg(F.array_sort(F.collect_list(F.struct("block", "before"))).alias("spans"))
    rows = docs.select(row.alias("_row"), F.col(f"`{id_col}`").cast("long").alias("_id"), F.col(f"`{source_col}`").alias("_of"), whole.alias("_whole"))
    rows = _sliced(rows, "_id", "_of", slices).drop("_of").repartition(parts, "_source", "_slice")
    ranked = rows.withColumn("_rank", F.row_number().over(Window.partitionBy("_source", "_slice").orderBy("_h", "_id", "_whole")))
    joined = ranked.join(spans.hint("shuffle_merge"), ["_source", "_slice"]).withColumn("_place", F.col("off") + F.col("_rank") - 1)
    block = (F.floor(F.col("_place") / block_rows) - F.floor(F.col("off") / block_rows)).cast("int")
    placed = joined.select("_row", (F.element_at("spans", block + 1)["before"] + F.pmod(F.col("_place"), F.lit(block_rows))).alias("_at"))
    width = -(-total // parts)
    return placed.repartitionById(parts, F.floor(F.col("_at") / width).cast("int")).sortWithinPartitions("_at").select("_row.*")
