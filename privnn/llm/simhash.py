"""SimHash near-duplicate detection by anchor-point covering.

Two 64-bit fingerprints that differ in at most t <= 3 bits differ in at most
t // 2 bits of one 32-bit half. In 31 bits of each half the codewords of the
perfect [31, 26] Hamming code are the anchors: covering radius 1, so every
fingerprint has one home anchor per half. A fingerprint is also sent to every
anchor within the covering radius plus t // 2, at most 16 per half, hence two
linked fingerprints meet at the home anchor of either one in some half. Anchors
with very many homes are split again by the [15, 11] Hamming code over the
blocks of the other half; this is exact, nothing is capped.

Defined results: null, empty and blank texts have fingerprint zero and are
linked like any other; repeated rows each get a row; a null doc_id takes part in
the links of its fingerprint but never names a component (the component_id is
null if no member has an id); an empty table gives an empty result. Columns
other than the id and the text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.llm.common import settle
from privnn.llm.components import components


def shingle_hashes(text: str | None, width: int) -> np.ndarray:
    """XXH64 (seed 42) of every run of width words, A-Z lower-cased."""
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if len(words) <= width:
        return np.array([digest(b" ".join(words), 42)], np.uint64)
    runs = zip(*(words[i:] for i in range(width)), strict=False)
    return np.fromiter((digest(b" ".join(run), 42) for run in runs), np.uint64, len(words) - width + 1)


def fingerprint(hashes: np.ndarray) -> int:
    """Bit k is 1 if it is set in over half the hashes; signed 64 bits."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 14):
        part = np.ascontiguousarray(hashes[at : at + (1 << 14)])
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """-> (doc_id, fp) with one row for each row of docs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = [fingerprint(shingle_hashes(t.as_py(), width)) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps, pa.int64())], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def _syndrome(x: np.ndarray, bits: int) -> np.ndarray:
    s = np.zeros(len(x), np.int64)
    for k in range(bits):
        s ^= np.where((x >> k) & 1, k + 1, 0)
    return s


def anchors(x: np.ndarray, bits: int, slack: int) -> tuple[np.ndarray, np.ndarray]:
    """Codewords of the perfect Hamming code of that many bits within distance
    1 + slack of each x (slack 0 or 1). Column 0 is the home anchor; the second
    result masks columns that repeat it."""
    s = _syndrome(x, bits)
    flip = lambda at: np.where(at > 0, np.int64(1) << np.maximum(at - 1, 0), 0)
    home = x ^ flip(s)
    columns, use = [home], [np.ones(len(x), bool)]
    if slack:
        for i in range(1, bits + 1):
            j = s ^ i
            good = (s > 0) & (j > i)  # each pair once; j is never 0 when i differs from s
            columns.append(np.where(good, x ^ flip(np.full(len(x), i)) ^ flip(j), home))
            use.append(good)
    return np.stack(columns, 1), np.stack(use, 1)


def _halves(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return fp & 0xFFFFFFFF, (fp >> 32) & 0xFFFFFFFF


def _covering_rows(batches: Iterator[pa.RecordBatch], slack: int, homes_only: bool = False) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        whole = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
        for at in range(0, len(whole), 1 << 14):
            fp = whole[at : at + (1 << 14)]
            for half, x in enumerate(_halves(fp)):
                code, use = anchors(x & 0x7FFFFFFF, 31, 0 if homes_only else slack)
                code, home = code | (half << 31), np.zeros(code.shape, bool)
                home[:, 0] = True
                yield pa.RecordBatch.from_arrays([pa.array(code[use]), pa.array(np.broadcast_to(fp[:, None], code.shape)[use]), pa.array(home[use])], names=["anchor", "fp", "home"])


def _split_rows(batches: Iterator[pa.RecordBatch], slack: int) -> Iterator[pa.RecordBatch]:
    """(anchor, fp, home, hot): rows of hot anchors move to finer ones."""
    for batch in batches:
        anchor, fp = (batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (0, 1))
        home, hot = (batch.column(i).to_numpy(zero_copy_only=False).astype(bool) for i in (2, 3))
        if (~hot).any():
            yield pa.RecordBatch.from_arrays([pa.array(anchor[~hot]), pa.array(fp[~hot]), pa.array(home[~hot])], names=["anchor", "fp", "home"])
        if hot.any():
            a, f, h = anchor[hot], fp[hot], home[hot]
            low, high = _halves(f)
            other = np.where(a >> 31 & 1, low, high)
            for block in (0, 1):
                code, use = anchors((other >> (16 * block)) & 0x7FFF, 15, slack)
                key = (np.int64(1) << 49) | (a[:, None] << 16) | (block << 15) | code
                here = np.zeros(code.shape, bool)
                here[:, 0] = h
                yield pa.RecordBatch.from_arrays([pa.array(key[use]), pa.array(np.broadcast_to(f[:, None], code.shape)[use]), pa.array(here[use])], names=["anchor", "fp", "home"])


class _Forest:
    """Union-find over fingerprints; keeps the pairs that joined two trees."""

    def __init__(self) -> None:
        self.up: dict[int, int] = {}
        self.pairs: list[tuple[int, int]] = []

    def root(self, x: int) -> int:
        up = self.up
        while (p := up.get(x, x)) != x:
            up[x] = up.get(p, p)
            x = p
        return x

    def add(self, left: np.ndarray, right: np.ndarray) -> None:
        for a, b in zip(left.tolist(), right.tolist(), strict=True):
            ra, rb = self.root(a), self.root(b)
            if ra != rb:
                self.up[max(ra, rb)] = min(ra, rb)
                self.pairs.append((a, b))

    def flush(self) -> pa.RecordBatch:
        a, b = np.array(self.pairs, np.int64).reshape(-1, 2).T
        self.up, self.pairs = {}, []
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])


def _compare(batches: Iterator[pa.RecordBatch], threshold: int, wide: int = 48) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by anchor, homes first. Emits links that span what is
    linked at each anchor, not all pairs."""
    forest = _Forest()

    def near(left: np.ndarray, right: np.ndarray) -> np.ndarray:
        return (np.bitwise_count((left ^ right).view(np.uint64)) <= threshold) & (left != right)

    def groups(anchor: np.ndarray, fp: np.ndarray, home: np.ndarray) -> None:
        starts = np.flatnonzero(np.r_[True, anchor[1:] != anchor[:-1]])
        ends = np.r_[starts[1:], len(anchor)]
        sizes = ends - starts
        size = np.repeat(sizes, sizes)
        small = size <= wide
        a, f, h = anchor[small], fp[small], home[small]
        for k in range(1, wide):
            same = np.flatnonzero(a[k:] == a[:-k])
            if not len(same):
                break
            same = same[(h[same] | h[same + k])]
            hit = same[near(f[same], f[same + k])]
            forest.add(f[hit], f[hit + k])
        for s, e in zip(starts[sizes > wide], ends[sizes > wide], strict=True):
            mine = fp[s:e][home[s:e]]
            for i in range(0, len(mine), 256):
                part = mine[i : i + 256]
                for j in range(s, e, 1 << 14):
                    x, y = np.nonzero(near(part[:, None], fp[None, j : min(e, j + (1 << 14))]))
                    forest.add(part[x], fp[j + y])

    held: list[np.ndarray] | None = None
    for batch in batches:
        now = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(3)]
        if held is not None:
            now = [np.concatenate(x) for x in zip(held, now, strict=True)]
        if not len(now[0]):
            continue
        cut = int(np.searchsorted(now[0], now[0][-1]))  # the last anchor may go on in the next batch
        if cut:
            groups(*(x[:cut] for x in now))
        held = [x[cut:] for x in now]
        if len(forest.up) > 500_000:
            yield forest.flush()
    if held is not None and len(held[0]):
        groups(*held)
    yield forest.flush()


def links(distinct_fps: DataFrame, threshold: int = 3, hot_homes: int = 8192) -> DataFrame:
    """(fp) without repeats -> (a, b): pairs that differ in 1..threshold bits,
    enough of them to connect whatever the threshold connects."""
    if not 0 <= threshold <= 3:
        raise ValueError("anchor covering by these codes holds for thresholds 0 to 3")
    slack = threshold // 2
    schema = "anchor long, fp long, home boolean"
    rows = distinct_fps.mapInArrow(lambda it: _covering_rows(it, slack), schema)
    homes = distinct_fps.mapInArrow(lambda it: _covering_rows(it, slack, True), schema)
    hot = settle(homes.groupBy("anchor").count().where(F.col("count") > hot_homes).select("anchor", F.lit(True).alias("hot")), "hot-anchors")
    if not hot.limit(1).isEmpty():
        rows = rows.join(hot, "anchor", "left").select("anchor", "fp", "home", F.coalesce("hot", F.lit(False)).alias("hot")).mapInArrow(lambda it: _split_rows(it, slack), schema)
    return (
        rows.repartition("anchor")
        .sortWithinPartitions("anchor", F.desc("home"))
        .mapInArrow(lambda it: _compare(it, threshold), "a long, b long")
        .select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
        .distinct()
    )


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, threshold: int = 3) -> DataFrame:
    """-> (doc_id, fp, component_id), one row for each row of docs."""
    fps = settle(fingerprints(docs, id_col, text_col, width), "fingerprints")
    nodes = settle(fps.groupBy("fp").agg(F.min("doc_id").alias("first_id")), "nodes")
    roots = components(links(nodes.select("fp"), threshold))
    by_root = (
        nodes.join(roots.withColumnRenamed("node", "fp"), "fp", "left")
        .select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    )
    named = by_root.join(by_root.groupBy("root").agg(F.min("first_id").alias("component_id")), "root")
    named = settle(named.select("fp", "component_id"), "components")
    return fps.join(named, "fp").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, threshold: int = 3) -> DataFrame:
    """docs without all but the smallest id of each component. Of rows that
    repeat a kept id one stays; rows without an id stay."""
    found = settle(near_duplicates(docs, id_col, text_col, width, threshold), "duplicates")
    kept = found.where("doc_id = component_id").groupBy(F.col("doc_id").alias("_kept")).count()
    some = docs.where(F.col(id_col).isNotNull()).join(kept.select("_kept"), F.col(id_col).cast("long") == F.col("_kept"), "left_semi")
    if not kept.where("count > 1").limit(1).isEmpty():
        some = some.dropDuplicates([id_col])
    if found.where("doc_id is null").limit(1).isEmpty():
        return some
    return some.unionByName(docs.where(F.col(id_col).isNull()))


def op6_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return near_duplicates(docs).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
