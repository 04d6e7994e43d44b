"""Mixing sources to target weights by Pfair scheduling, DataFrame only.

Documents of a source form blocks of block_rows. In a phase (as long as the same
sources still have blocks) a source's share w is its target weight over the sum of
the weights, an exact fraction; the j-th block of a source is released at
floor((j - 1) / w) and due at ceil(j / w) in whole-number arithmetic. Taking, in
every slot, the released block with the earliest deadline gives a schedule that
misses no deadline, so in every prefix of a phase each source is less than one
block from its target share. When a source runs out, the next phase shares its
slots among the others. No document is dropped or repeated.

Weights are read as the decimals they are written as. If they have a short period
(their smallest whole ratios sum to at most 100 periods), it is scheduled once and
slots of all blocks follow by arithmetic; otherwise, as with powers of document
counts, the driver lays out the phase, three numbers for each block. The driver holds
a row for each source and phase, and blocks grow so that there are at most max_blocks
of them (block_rows documents each in smaller tables). Defined results: a null source is a source of its own; null and repeated ids are placed as
often as they occur; an empty table gives an empty result; weights must be
positive, and sources without a weight get the smallest one given. Other columns
are ignored.
"""

from __future__ import annotations

import heapq
import json
import math
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privnn.llm.common import settle

def whole_parts(weights: list[float], period: int) -> list[int]:
    """Positive whole numbers that sum to the period, nearest to the weights
    (largest remainders)."""
    total = sum(weights)
    spare = period - len(weights)
    exact = [w / total * spare for w in weights]
    parts = [1 + int(e) for e in exact]
    for i in sorted(range(len(weights)), key=lambda i: (int(exact[i]) - exact[i], i))[: period - sum(parts)]:
        parts[i] += 1
    return parts


def ratios(weights: list) -> list[int]:
    """The smallest whole numbers in the exact ratio of the weights."""
    exact = [Fraction(str(w)) for w in weights]
    shared = math.lcm(*[e.denominator for e in exact])
    whole = [int(e * shared) for e in exact]
    least = math.gcd(*whole)
    return [w // least for w in whole]


def schedule(parts: list[int], most: list[int] | None = None) -> list[list[int]]:
    """Slots of every source's blocks, earliest deadline first among released
    blocks: one period, or until a source has placed as many as most allows."""
    total = sum(parts)
    released: list[tuple[int, int, int]] = []
    future = [(0, i, 1) for i in range(len(parts))]
    heapq.heapify(future)
    out: list[list[int]] = [[] for _ in parts]
    slot = 0
    while most or slot < total:
        while future and future[0][0] <= slot:
            _, i, j = heapq.heappop(future)
            heapq.heappush(released, (-(-j * total // parts[i]), i, j))
        due, i, j = heapq.heappop(released)
        if due <= slot:
            raise AssertionError("a deadline is missed")
        out[i].append(slot)
        slot += 1
        if most and j == most[i]:
            break
        heapq.heappush(future, (j * total // parts[i], i, j + 1))
    return out


def phases(blocks: list[int], weights: list, period: int = 1000, chunk: int = 4096) -> list[dict]:
    """For each phase and source in it one row or more: source (index), phase,
    first (block), count, base (slot of the phase), parts (blocks a period), period,
    and for the blocks of a period slots, releases and deadlines (offsets)."""
    left, done, base, out, number = list(blocks), [0] * len(blocks), 0, [], 0
    while active := [i for i, n in enumerate(left) if n]:
        parts = ratios([weights[i] for i in active])
        length = sum(parts)
        short = length <= 100 * period
        slots = schedule(parts, None if short else [left[i] for i in active])
        if short:  # the phase ends with the first source that runs out
            end = 1 + min((left[i] - 1) // parts[k] * length + slots[k][(left[i] - 1) % parts[k]] for k, i in enumerate(active))
        else:
            end = sum(map(len, slots))
        for k, i in enumerate(active):
            release = [j * length // parts[k] for j in range(len(slots[k]))]
            due = [-(-(j + 1) * length // parts[k]) for j in range(len(slots[k]))]
            row = {"source": i, "phase": number, "base": base}
            if short:
                n = end // length * parts[k] + sum(s < end % length for s in slots[k])
                out.append(row | {"first": done[i], "count": n, "parts": parts[k], "period": length, "slots": slots[k], "releases": release, "deadlines": due})
            else:
                n = len(slots[k])
                for a in range(0, n, chunk):
                    b = min(n, a + chunk)
                    out.append(row | {"first": done[i] + a, "count": b - a, "parts": b - a, "period": 0, "slots": slots[k][a:b], "releases": release[a:b], "deadlines": due[a:b]})
            done[i] += n
            left[i] -= n
        base += end
        number += 1
    return out


PLAN = pa.schema([(c, pa.int64()) for c in ("source", "phase", "first", "count", "base", "parts", "period")] + [(c, pa.list_(pa.int64())) for c in ("slots", "releases", "deadlines")])


def mix(docs: DataFrame, weights: dict | None = None, alpha: float = 0.5, source_col: str = "source", id_col: str = "doc_id", block_rows: int = 16, period: int = 1000, bucket_rows: int = 2000, max_blocks: int = 4_000_000) -> DataFrame:
    """-> the id and source columns and slot, place (within the block), phase, block, release
    and deadline (slots of the phase). weights: source -> positive number; without
    it each source weighs its number of documents to the power alpha."""
    spark = docs.sparkSession
    # a number for each row, so that null and repeated ids of a source spread too
    rows = settle(docs.select(F.col(id_col).alias("_i"), F.col(source_col).alias("_src")).withColumn("_u", F.monotonically_increasing_id()), "rows")
    counts = sorted(((r[0], r[1]) for r in rows.groupBy("_src").count().collect()), key=lambda x: (x[0] is not None, str(x[0])))  # one row a source
    block_rows = max(block_rows, -(-sum(n for _, n in counts) // max_blocks))
    if weights is not None and (not weights or min(weights.values()) <= 0):
        raise ValueError("weights must be positive")
    of = [n**alpha if weights is None else weights.get(s, min(weights.values())) for s, n in counts]
    plan = phases([-(-n // block_rows) for _, n in counts], of, period)
    names = [{"n": i, "s": None if s is None else str(s)} for i, (s, _) in enumerate(counts)]
    inline = lambda rows, schema: spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{schema}>>")))
    sources = inline(names, "n:int,s:string")
    planned = spark.createDataFrame(pa.Table.from_pylist(plan, PLAN))
    buckets = max(1, -(-max((n for _, n in counts), default=1) // bucket_rows))
    keyed = rows.join(F.broadcast(sources) if len(names) <= 100_000 else sources, F.col("_src").cast("string").eqNullSafe(F.col("s"))).drop("s").withColumn("_b", F.pmod(F.xxhash64("_i", "_u"), F.lit(buckets)))
    before = keyed.groupBy("n", "_b").count().select("n", "_b", (F.sum("count").over(Window.partitionBy("n").orderBy("_b")) - F.col("count")).alias("_before"))
    ranked = keyed.withColumn("_k", F.row_number().over(Window.partitionBy("n", "_b").orderBy("_i", "_u")) - 1).join(before, ["n", "_b"]).withColumn("_k", F.col("_k") + F.col("_before"))
    block = F.floor(F.col("_k") / block_rows)
    at = lambda c: F.col("base") + F.expr("j div parts") * F.col("period") + F.get(c, (F.col("j") % F.col("parts")).cast("int"))
    blocks = (
        planned.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("count") - 1) / 4096))).alias("chunk"))
        .where("count > 0")
        .select("*", F.explode(F.sequence(F.col("chunk") * 4096, F.least(F.col("count"), (F.col("chunk") + 1) * 4096) - 1)).alias("j"))
        .select(
            F.col("source").cast("int").alias("n"), (F.col("first") + F.col("j")).alias("block"), F.col("phase").cast("int").alias("phase"),
            at("slots").alias("slot"), at("releases").alias("release"), at("deadlines").alias("deadline"),
        )
    )
    placed = ranked.withColumn("block", block).withColumn("place", (F.col("_k") - block * block_rows).cast("int")).join(blocks, ["n", "block"])
    return placed.select(F.col("_i").alias(id_col), F.col("_src").alias(source_col), "slot", "place", "phase", "block", "release", "deadline")


def op9_mixing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source")
    return mix(docs)
