"""Best-fit packing of token sequences by length patterns.

The lengths of all pieces form a histogram of at most max_len numbers. Patterns
of one to three lengths that fill a sequence exactly get repeat counts by
non-negative least squares, counts over a quarter are rounded up as far as pieces
last, largest first, and what they leave is packed best fit, longest first, on the
histogram itself. The plan has a size that depends on max_len alone; ranks within a
length then give every piece its place without moving any text.

Where the documents have an order (order_cols, such as a mixture's slot and place),
it is cut into up to eight windows of at least window_rows pieces. Each window is
planned by itself, and a plan's sequences are dealt to 64 rounds that take every
length's pieces in order; then sequences are numbered by the mean place of their
pieces, so sequence numbers follow the order of the documents.

Defined results: a null or empty text is the end token alone; repeated rows are
packed as often as they occur; a null doc_id is carried along; an empty table
gives an empty result. Columns other than the id and the text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privnn.llm.common import settle, worker_cache


def _encoder(vocab_path: str):
    """text -> ids of the tokenizer file at vocab_path, as `tokenizers` gives them.
    A text with the string of an added token goes to that library; all others give
    the same ids with the vocabulary's ranks alone, in half the time."""
    key = ("encoder", vocab_path)
    cache = worker_cache()
    if key not in cache:
        import json
        import re

        import tiktoken
        from privnn._tokenizer_assets import PATTERN
        from tokenizers import Tokenizer

        # the byte alphabet of byte-level BPE: printable bytes stand for themselves, others follow from 256 on
        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
        rest = [b for b in range(256) if b not in set(plain)]
        byte_of = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}
        with open(vocab_path, encoding="utf-8") as f:
            file = json.load(f)
        added = [t["content"] for t in file["added_tokens"]]
        ranks = {bytes(byte_of[c] for c in token): i for token, i in file["model"]["vocab"].items() if token not in added and all(c in byte_of for c in token)}
        plain_ids = tiktoken.Encoding("byte-bpe", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_to_numpy
        whole = Tokenizer.from_file(vocab_path)
        special = re.compile("|".join(map(re.escape, added)) or r"(?!)")

        def ids(text: str) -> np.ndarray:
            if special.search(text):
                return np.array(whole.encode(text, add_special_tokens=False).ids, np.int64)
            return plain_ids(text, disallowed_special=())

        cache[key] = ids
    return cache[key]


def default_vocab() -> str:
    from privnn._tokenizer_assets import path

    return path("byte_bpe_50k.json")


def piece_starts(n: int, max_len: int) -> list[int]:
    """Only a document longer than max_len is cut; its first piece may be shorter."""
    first = n if n <= max_len else n % max_len or max_len
    return [0, *range(first, n, max_len)]


def tokenized_pieces(docs: DataFrame, id_col: str, text_col: str, max_len: int, vocab_path: str, end_id: int, order_cols: tuple[str, ...] = ()) -> DataFrame:
    """-> (doc_id, piece, start, length, ids_crc32, _o0 .. for the order)"""
    order = [f"_o{i}" for i in range(len(order_cols))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zlib

        encode = _encoder(vocab_path)
        for batch in batches:
            rows: list[tuple] = []
            owners = []
            for row, (doc_id, text) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1), strict=True)):
                ids = np.append(encode(text.as_py() or ""), end_id).astype("<u4")
                starts = piece_starts(len(ids), max_len)
                for k, (s, e) in enumerate(zip(starts, [*starts[1:], len(ids)], strict=True)):
                    rows.append((doc_id, k, s, e - s, zlib.crc32(ids[s:e])))
                    owners.append(row)
            columns = zip(*rows, strict=True) if rows else [[]] * 5
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            kept = [batch.column(i).take(pa.array(owners, pa.int64())) for i in range(2, 2 + len(order))]
            yield pa.RecordBatch.from_arrays([*[pa.array(list(c), t) for c, t in zip(columns, types, strict=True)], *kept], names=["doc_id", "piece", "start", "length", "ids_crc32", *order])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *[F.col(c).cast("long").alias(o) for c, o in zip(order_cols, order, strict=True)]).mapInArrow(run, ", ".join(["doc_id long, piece int, start long, length long, ids_crc32 long", *[f"{o} long" for o in order]]))


def full_patterns(max_len: int) -> np.ndarray:
    """All a >= b >= c >= 0 with a + b + c = max_len, as rows."""
    found = [(a, b, max_len - a - b) for a in range(1, max_len + 1) for b in range((max_len - a + 1) // 2, min(a, max_len - a) + 1)]
    return np.array(found, np.int64).reshape(-1, 3)


def fit_counts(patterns: np.ndarray, hist: np.ndarray, steps: int = 600) -> np.ndarray:
    """Non-negative x that bring the patterns' lengths close to hist in the
    least-squares sense, by multiplicative updates; lengths of under an eighth of
    a sequence weigh less, as they fill gaps easily."""
    size = len(hist)
    weight = np.where(np.arange(size) < size // 8, 0.3, 1.0)
    weight[0] = 0
    target = hist * weight
    x = np.minimum.reduce([np.where(patterns[:, i] > 0, hist[patterns[:, i]], np.inf) for i in range(3)]).astype(float)
    x = np.where(x > 0, x / np.maximum(1, np.bincount(patterns.ravel(), minlength=size)[patterns[:, 0]]), 0)
    live = x > 0
    rows, x = patterns[live], x[live]
    want = target[rows].sum(1)
    for _ in range(steps if len(rows) else 0):
        made = np.bincount(rows.ravel(), np.repeat(x, 3), size) * weight
        x *= want / np.maximum(made[rows].sum(1), 1e-9)
    out = np.zeros(len(patterns))
    out[live] = x
    return out


def best_fit(hist: np.ndarray, max_len: int) -> list[tuple[tuple[int, ...], int]]:
    """Best fit decreasing over a histogram: (lengths in a bin, number of such bins)."""
    open_bins: list[list[tuple[tuple[int, ...], int]]] = [[] for _ in range(max_len + 1)]
    filled = np.zeros(max_len + 1, np.int64)

    def put(lengths: tuple[int, ...], count: int, room: int) -> None:
        if count:
            open_bins[room].append((lengths, count))
            filled[room] += 1

    for length in range(max_len, 0, -1):
        left = int(hist[length])
        while left:
            rooms = np.flatnonzero(filled[length:])
            if len(rooms):
                room = length + int(rooms[0])
                lengths, count = open_bins[room].pop()
                filled[room] -= 1
            else:
                room, lengths, count = max_len, (), left
            each = room // length
            whole = min(count, left // each)
            put(lengths + (length,) * each, whole, room - each * length)
            left, count = left - whole * each, count - whole
            if left and count:  # fewer than a bin takes
                put(lengths + (length,) * left, 1, room - left * length)
                left, count = 0, count - 1
            if lengths:
                put(lengths, count, room)
    return [b for bins in open_bins for b in bins]


def plan(hist: np.ndarray, max_len: int) -> list[tuple[tuple[int, ...], int]]:
    """hist[l] pieces of each length l <= max_len -> patterns and their counts,
    which use every piece exactly once."""
    left = hist.astype(np.int64).copy()
    chosen: list[tuple[tuple[int, ...], int]] = []
    if left[max_len]:
        chosen.append(((max_len,), int(left[max_len])))
        left[max_len] = 0
    patterns = full_patterns(max_len)
    fitted = fit_counts(patterns, left)
    counts = np.where(fitted > 0.25, np.ceil(fitted), 0).astype(np.int64)
    for k in np.argsort(-fitted, kind="stable"):
        if not counts[k]:
            break
        lengths = tuple(int(v) for v in patterns[k] if v)
        need = {v: lengths.count(v) for v in lengths}
        times = min(int(counts[k]), *(int(left[v]) // c for v, c in need.items()))
        if times:
            chosen.append((lengths, times))
            for v, c in need.items():
                left[v] -= times * c
    return chosen + best_fit(left, max_len)


def in_rounds(chosen: list[tuple[tuple[int, ...], int]], rounds: int) -> list[tuple[tuple[int, ...], int]]:
    """The same patterns and counts, each pattern's share of every round in turn;
    patterns of few sequences start at different rounds."""
    counts = np.array([n for _, n in chosen], np.int64)
    phase = (np.arange(len(chosen)) + 0.5) * 0.6180339887 % 1
    ends = [np.floor(counts * b / rounds + phase).astype(np.int64) for b in range(rounds)] + [counts]
    return [(chosen[k][0], int(n)) for a, b in zip(ends, ends[1:], strict=False) for k, n in enumerate(b - a) if n] if rounds > 1 else chosen


def _places(chosen: list[tuple[tuple[int, ...], int]], max_len: int, window: int = 0, sequence: int = 0) -> tuple[list[tuple], int]:
    """Rows (key of window, length and first rank; sequence of the first rank;
    offset; first rank), and the next free sequence."""
    used, rows = np.zeros(max_len + 1, np.int64), []
    for lengths, count in chosen:
        at = 0
        for v in lengths:
            rows.append((((window * (max_len + 1) + v) << 44) | int(used[v]), sequence, at, int(used[v])))
            used[v] += count
            at += v
        sequence += count
    return rows, sequence


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_len: int = 1024, vocab_path: str | None = None, end_id: int = 2, bucket_rows: int = 20_000, order_cols: tuple[str, ...] = (), window_rows: int = 20_000) -> DataFrame:
    """-> (doc_id, piece, start, length, ids_crc32, sequence_id, offset). order_cols:
    whole numbers; the first ones are spread evenly over the documents."""
    pieces = settle(tokenized_pieces(docs, id_col, text_col, max_len, vocab_path or default_vocab(), end_id, order_cols).withColumn("_row", F.monotonically_increasing_id()), "pieces")
    order = [f"_o{i}" for i in range(len(order_cols))]
    windows, share = 1, F.lit(0.0)
    if order:
        low, high, n = pieces.agg(F.min("_o0"), F.max("_o0"), F.count("*")).first()
        windows = min(8, max(1, n // window_rows))
        share = F.coalesce((F.col("_o0") - (low or 0)) / ((high or 0) - (low or 0) + 1), F.lit(0.0))  # nulls first
    split = pieces.withColumn("_window", F.floor(share * windows).cast("int"))
    hists = np.zeros((windows, max_len + 1), np.int64)
    for r in split.groupBy("_window", "length").count().collect():  # at most windows * max_len rows
        hists[r[0], r[1]] = r[2]
    places, sequence = [], 0
    for w in range(windows):
        rows, sequence = _places(in_rounds(plan(hists[w], max_len), 64 if order else 1), max_len, w, sequence)
        places += rows
    places.sort()
    keys, sequences, offsets, ranks = (np.array(c, np.int64) for c in zip(*places, strict=True)) if places else (np.empty(0, np.int64),) * 4
    buckets = max(1, -(-int(hists.max()) // bucket_rows))
    spread = split.withColumn("_bucket", F.floor((share * windows - F.col("_window")) * buckets) if order else F.pmod(F.xxhash64("_row"), F.lit(buckets)))
    by = ["_window", "length"]
    counts = spread.groupBy(*by, "_bucket").count()
    before = counts.select(*by, "_bucket", (F.sum("count").over(Window.partitionBy(*by).orderBy("_bucket")) - F.col("count")).alias("_before"))
    ranked = (
        spread.withColumn("_rank", F.row_number().over(Window.partitionBy(*by, "_bucket").orderBy(*order, "doc_id", "piece", "_row")) - 1)
        .join(before, [*by, "_bucket"])
        .withColumn("_rank", F.col("_rank") + F.col("_before"))
    )

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank, window = (batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (3, 5, 6))
            at = np.searchsorted(keys, ((window * (max_len + 1) + length) << 44) | rank, side="right") - 1
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequences[at] + rank - ranks[at]), pa.array(offsets[at]), *batch.columns[7:]], names=[*batch.schema.names[:5], "sequence_id", "offset", *batch.schema.names[7:]])

    columns = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "_rank", "_window", *([share.alias("_share")] if order else []))
    placed = ranked.mapInArrow(place, columns + (", _share double" if order else ""))
    return _numbered(settle(placed, "placed"), max(1, -(-sequence // bucket_rows))) if order else placed


def _numbered(placed: DataFrame, buckets: int) -> DataFrame:
    """placed with sequences numbered from 0 by the mean share (0 to 1) of their pieces."""
    means = placed.groupBy("sequence_id").agg(F.avg("_share").alias("_at")).withColumn("_b", F.floor(F.col("_at") * buckets))
    sizes = means.groupBy("_b").count()
    before = sizes.select("_b", (F.sum("count").over(Window.orderBy("_b")) - F.col("count")).alias("_before"))  # one row a bucket
    ranks = means.withColumn("_n", F.row_number().over(Window.partitionBy("_b").orderBy("_at", "sequence_id")) - 1).join(before, "_b").select("sequence_id", (F.col("_n") + F.col("_before")).alias("_number"))
    return placed.join(ranks, "sequence_id").select("doc_id", "piece", "start", "length", "ids_crc32", F.col("_number").cast("long").alias("sequence_id"), "offset")


def op10_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"))
