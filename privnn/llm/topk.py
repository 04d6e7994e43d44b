"""Exact top-k inner products with an impact-ordered, score-at-a-time index.

Components are floor(64 x). The index holds the vectors in shards of bounded
size. A posting segment is what one dimension holds of one quantised impact (level
of |value| and sign): the list of its members. A shard's segments stand in files in
descending order of impact, in rounds of neighbouring levels, beside the length of
what the rounds so far leave out of each vector (lower segments and the error of
quantising). Queries take the rounds in that order and add query weight times impact
to the members' scores; a block of queries takes a round in one matrix product, and
a round that no query of a block needs is never unpacked. What is left out bounds a
vector's product with the query, so a query stops only when these bounds prove that
few vectors can still be among its best k; these are rescored exactly. The best k of
all shards are merged.

Defined results: vectors that are null or hold a null or non-finite component
take no part, nor do rows without an id; missing components of shorter vectors
count as zero; rows that share the query's id are not its candidates; repeated
query rows each get their own list; an empty table gives an empty result. Other
columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privnn.llm.common import settle

LEVELS = 16
ROUND = 4
SHARD_ROWS = 8192
BLOCK_ROWS = 256
CHUNK = 64  # blocks of queries that meet a shard in one task


def usable(rows: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 64) -> DataFrame:
    """-> (vec_id, v): whole-number components of the vectors that take part."""
    good = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    vec = F.transform(F.col(vec_col), lambda x: x.cast("double"))
    return rows.where(F.col(id_col).isNotNull() & F.col(vec_col).isNotNull() & F.forall(vec, good)).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(vec, lambda x: F.floor(x * scale).cast("long")).alias("v"))


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if isinstance(lists, pa.ChunkedArray):
        lists = lists.chunk(0) if lists.num_chunks else pa.array([], pa.list_(pa.int64()))
    sizes = np.diff(lists.offsets.to_numpy())
    flat = lists.flatten().to_numpy(zero_copy_only=False)
    width = int(sizes.max()) if len(sizes) else 0
    if (sizes == width).all():
        return flat.reshape(len(sizes), width)
    out = np.zeros((len(sizes), width), np.int64)
    out[np.repeat(np.arange(len(sizes)), sizes), np.concatenate([np.arange(s) for s in sizes])] = flat
    return out


def segments(vectors: np.ndarray) -> list[dict]:
    """Rounds of posting segments in descending order of impact: dims and impacts of
    the segments, where each one's members start, the members, and left, the length
    of what this round and those before leave out of each vector."""
    size = np.abs(vectors)
    step = max(1, -(-int(size.max(initial=0)) // LEVELS))
    level = (size - 1) // step  # zeros: -1, in no segment
    left, out = vectors.astype(float), []
    for low in range(LEVELS - ROUND, -1, -ROUND):
        members, dims = np.nonzero((level >= low) & (level < low + ROUND))
        value = vectors[members, dims]
        impact = np.sign(value) * (level[members, dims] * step + (step + 1) / 2)
        left[members, dims] -= impact
        order = np.lexsort((members, impact, dims, -np.abs(impact)))
        members, dims, impact = members[order], dims[order], impact[order]
        starts = np.flatnonzero(np.r_[True, (np.diff(dims) != 0) | (np.diff(impact) != 0)]) if len(members) else np.empty(0, np.int64)
        out.append({"dims": dims[starts].astype("<i4"), "impacts": impact[starts].astype("<f8"), "starts": starts.astype("<i4"), "members": members.astype("<i4"), "left": np.sqrt(np.einsum("nd,nd->n", left, left)).astype("<f8")})
    return out


PARTS = {"dims": "<i4", "impacts": "<f8", "starts": "<i4", "members": "<i4", "left": "<f8"}


class Shard:
    """A shard's vectors and its rounds of posting segments."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, rounds: list[dict] | None = None) -> None:
        self.ids, self.vectors = ids, vectors
        self.top = int(np.abs(vectors).max()) if vectors.size else 0
        self.rounds = segments(vectors) if rounds is None else rounds
        self.exact = vectors.astype(float)
        self._unpacked: dict[tuple[int, type], np.ndarray] = {}

    def _matrix_of(self, r: int, kind: type) -> np.ndarray:
        """A round's segments over all dimensions, for a block of queries."""
        if (r, kind) not in self._unpacked:
            z = self.rounds[r]
            sizes = np.diff(np.r_[z["starts"], len(z["members"])])
            m = np.zeros(self.vectors.shape, kind)
            m[z["members"], np.repeat(z["dims"], sizes)] = np.repeat(z["impacts"], sizes)
            self._unpacked[r, kind] = m
        return self._unpacked[r, kind]

    def best(self, queries: np.ndarray, own: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray]]:
        """For each query, (ids, scores) of the best k, by score, then id."""
        n, d = self.vectors.shape
        width = min(d, queries.shape[1])
        q = np.zeros((len(queries), d), np.int64)
        q[:, :width] = queries[:, :width]
        found: list[tuple[np.ndarray, np.ndarray]] = [(np.empty(0, np.int64), np.empty(0, np.int64))] * len(q)
        if not n or not len(q):
            return found
        limit = 2 * d * (self.top + 1) * (int(np.abs(q).max(initial=0)) + 1)
        narrow = limit < 1 << 24  # sums of halves are then whole in single precision
        kind = np.float32 if narrow else np.float64
        length, live = np.sqrt((q.astype(float) ** 2).sum(1)), np.arange(len(q))
        sums = np.where(self.ids[None, :] == own[:, None], -np.inf, 0.0).astype(kind)
        for r, z in enumerate(self.rounds):
            left = z["left"]
            sums += q[live].astype(kind) @ self._matrix_of(r, kind).T
            slack = length[live, None].astype(kind) * (left[None, :] * (1 + 1e-5)).astype(kind) + kind(1e-6 * limit)  # rounding up
            bar = np.partition(sums - slack, n - k, axis=1)[:, n - k] if n > k else np.full(len(live), -np.inf)
            maybe = (sums + slack >= bar[:, None]) & (sums > -np.inf)
            done = maybe.sum(1) <= max(8 * k, n // 16) if r + 1 < len(self.rounds) else np.ones(len(live), bool)
            for i in np.flatnonzero(done):
                at = np.flatnonzero(maybe[i])
                scores = (self.exact[at] @ q[live[i]].astype(float)).astype(np.int64) if limit < 1 << 53 else self.vectors[at] @ q[live[i]]
                top = np.lexsort((self.ids[at], -scores))[:k]
                found[live[i]] = self.ids[at[top]], scores[top]
            live, sums = live[~done], sums[~done]
            if not len(live):
                break
        return found


def _blocks(vectors: DataFrame, count: int, schema: str, pack) -> DataFrame:
    """Rows dealt to count blocks by a hash, each packed by pack(number, table)."""
    spread = vectors.withColumn("s", F.pmod(F.xxhash64(F.col("vec_id"), F.monotonically_increasing_id()), F.lit(count)))
    return spread.groupBy("s").applyInArrow(lambda t: pack(t.column("s")[0].as_py(), t.column("vec_id").to_numpy().astype("<i8"), _matrix(t.column("v")).astype("<i8")), schema)


def index(vectors: DataFrame, shards: int) -> DataFrame:
    """-> (shard, ids, body, width, rounds): the shards' vectors and their posting
    segments as packed numbers, one row a shard."""

    def pack(number: int, ids: np.ndarray, m: np.ndarray) -> pa.Table:
        rounds = [{k: z[k].tobytes() for k in PARTS} for z in segments(m)]
        kind = pa.list_(pa.struct([(k, pa.binary()) for k in PARTS]))
        return pa.table({"shard": pa.array([number], pa.int64()), "ids": [ids.tobytes()], "body": [m.tobytes()], "width": pa.array([m.shape[1]], pa.int32()), "rounds": pa.array([rounds], kind)})

    return _blocks(vectors, shards, "shard long, ids binary, body binary, width int, rounds array<struct<" + ",".join(f"{k}:binary" for k in PARTS) + ">>", pack)


def top_k(rows: DataFrame, k: int = 20, every: int = 20, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """-> (query_id, rank, vec_id, score); queries are rows whose id is divisible by every."""
    vectors = settle(usable(rows, id_col, vec_col), "vectors")
    n = vectors.count()
    shards = max(1, -(-n // SHARD_ROWS))
    queries = vectors.where(F.pmod("vec_id", F.lit(every)) == 0)
    blocks = max(1, -(-queries.count() // BLOCK_ROWS))

    def pack(number: int, ids: np.ndarray, m: np.ndarray) -> pa.Table:
        return pa.table({"block": pa.array([number], pa.int64()), "q_ids": [ids.tobytes()], "q_body": [m.tobytes()], "q_width": pa.array([m.shape[1]], pa.int32())})

    asked = settle(_blocks(queries, blocks, "block long, q_ids binary, q_body binary, q_width int", pack), "queries")
    held = settle(index(vectors, shards), "shards")
    # a shard goes once to every CHUNK blocks of queries; only the blocks, a few hundred queries each, go to every shard
    chunk = F.floor(F.col("block") / CHUNK)
    meet = asked.withColumn("chunk", chunk).withColumn("shard", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long"))))
    held = held.withColumn("chunk", F.explode(F.sequence(F.lit(0).cast("long"), F.lit((blocks - 1) // CHUNK).cast("long"))))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = [pa.table({c: pa.array([], pa.int64()) for c in ("q", "query_id", "vec_id", "score")})]
        for s in left.to_pylist():
            ids = np.frombuffer(s["ids"], "<i8")
            shard = Shard(ids, np.frombuffer(s["body"], "<i8").reshape(len(ids), s["width"]), [{p: np.frombuffer(z[p], t) for p, t in PARTS.items()} for z in s["rounds"]])
            for r in right.to_pylist():
                q_ids = np.frombuffer(r["q_ids"], "<i8")
                found = shard.best(np.frombuffer(r["q_body"], "<i8").reshape(len(q_ids), r["q_width"]), q_ids, k)
                sizes = [len(f[0]) for f in found]
                columns = np.repeat(r["block"] * BLOCK_ROWS * 64 + np.arange(len(q_ids)), sizes), np.repeat(q_ids, sizes), *(np.concatenate([f[i] for f in found]).astype(np.int64) for i in (0, 1))
                out.append(pa.table(dict(zip(("q", "query_id", "vec_id", "score"), map(pa.array, columns), strict=True))))
        return pa.concat_tables(out)

    best = held.groupBy("shard", "chunk").cogroup(meet.groupBy("shard", "chunk")).applyInArrow(run, "q long, query_id long, vec_id long, score long")
    by = Window.partitionBy("q").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op8_exact_top_k(spark, sf_dir: str) -> DataFrame:
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


OP8_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS DOUBLE)) AS q
  FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
),
s AS (
  SELECT a.vec_id AS query_id, b.vec_id AS vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score
  FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0
),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 20
"""
