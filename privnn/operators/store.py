"""Padding, encryption, tokens, and the three parties: owner, server, client.

The server holds (token, chunk, body) and sees tokens only. A published store is a
folder of files sorted by token, so a fetch reads few row groups. Keys travel in a
one-row table that is broadcast, never as literals: plans and event logs show a
column's name only.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from privnn.operators.local import nearest
from privnn.operators.nn import asof_global, dist2, exact_nn_tiled, range_join
from privnn.operators.partition import Partition
from privnn.operators.voronoi import Domain
from privnn.util import at_once, runs, settle

RECORD = 24
#: Records in one sealed body at most: a value of a gigabyte.
CHUNK = (1 << 30) // RECORD
#: What a task seals at least, unless there are too few tasks for all cores.
TASK_BYTES = 8 << 20


@dataclass(frozen=True)
class Cipher:
    """A standard cipher by its name in Spark: AES-256 in GCM or CBC; ECB is only
    a control that shows what not to use."""

    key: bytes
    mode: str = "GCM"

    @staticmethod
    def generate(mode: str = "GCM") -> Cipher:
        return Cipher(os.urandom(32), mode)

    def with_key(self, rows: DataFrame) -> DataFrame:
        """rows with the column that seal and open read."""
        return rows.join(F.broadcast(rows.sparkSession.createDataFrame([(bytearray(self.key),)], "_key binary")))  # one row

    def seal(self, body: Column, bound: Column | None = None) -> Column:
        key, mode, pad = F.col("_key"), F.lit(self.mode), F.lit("DEFAULT")
        if bound is not None and self.mode == "GCM":
            return F.aes_encrypt(body, key, mode, pad, F.lit(b""), bound.cast("binary"))
        return F.aes_encrypt(body, key, mode, pad)

    def open(self, body: Column, bound: Column | None = None) -> Column:
        key, mode, pad = F.col("_key"), F.lit(self.mode), F.lit("DEFAULT")
        if bound is not None and self.mode == "GCM":
            return F.try_aes_decrypt(body, key, mode, pad, bound.cast("binary"))
        return F.try_aes_decrypt(body, key, mode, pad)

    def sealed_len(self, n: int) -> int:
        return n + 28 if self.mode == "GCM" else (16 if self.mode == "CBC" else 0) + 16 * (n // 16 + 1)


def packed(value: Column) -> Column:
    """Sixteen hex digits of a long, sign-safe."""
    return F.lpad(F.hex(value.cast("long")), 16, "0")


def issue_tokens(regions: DataFrame) -> DataFrame:
    """A random identifier for each region, from the system's randomness, written
    once so that no retry changes it."""

    def named(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.append_column("token", pa.array([os.urandom(16).hex() for _ in range(len(batch))], pa.string()))

    kind = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in regions.schema.fields)
    return settle(regions.mapInArrow(named, f"{kind}, token string"), "directory")


def elements(membership: DataFrame, sites: DataFrame) -> DataFrame:
    """(rid, pid, x, y): the records of every region; all points of a site count."""
    return places(membership, sites).select("rid", F.explode("pids").alias("pid"), "x", "y")


def places(membership: DataFrame, sites: DataFrame) -> DataFrame:
    """(rid, pids, x, y): the same, all points of a place in one row."""
    return membership.join(sites.select("site_id", "pids", "x", "y"), "site_id").select("rid", "pids", "x", "y")


def _body(pid: np.ndarray, x: np.ndarray, y: np.ndarray) -> bytes:
    """Records as they are sealed: three big-endian longs each."""
    return np.stack([pid, x, y], 1).astype(">i8").tobytes()


def _records(body: bytes) -> np.ndarray:
    """The real records (pid, x, y) of an opened body, which begins with their count."""
    n = int.from_bytes(body[:8], "big")
    return np.frombuffer(body, ">i8", 3 * n, 8).reshape(n, 3).astype(np.int64)


def seal_elements(records: DataFrame, directory: DataFrame, cipher: Cipher, policy: str = "max", bucket: int = 64, chunk_records: int = CHUNK, counts: DataFrame | None = None) -> DataFrame:
    """(rid, pid, x, y), or (rid, pids, x, y) with all points of a place in a list ->
    (token, chunk, body). Every element has a count of real records, these
    records in random order, and random bytes up to the size that the policy sets: the
    largest element ('max'), the next multiple of bucket ('bucket', leaks more), or
    none ('none', a control). It is one sealed body, unless it passes what a single
    value can hold; then each chunk is one. One task lays out an element, as one
    client opens it, and seals it there; elements are dealt to tasks by their number,
    so that neither full nor empty ones meet in one. counts: (rid, n) of the records,
    if known."""
    pids = F.col("pids") if "pids" in records.columns else F.array("pid")
    whole = records.select(F.col("rid").cast("int").alias("rid"), F.lit(None).cast("string").alias("token"), pids.cast("array<long>").alias("pids"), *(F.col(c).cast("long").alias(c) for c in ("x", "y")))
    counts = whole.groupBy("rid").agg(F.sum(F.size("pids")).alias("n")) if counts is None else counts
    most, k = at_once(records.sparkSession, counts.agg(F.max("n")).first, directory.count)
    largest = most[0] or 0
    chunks = max(1, -(-largest // chunk_records))

    def body(n: int, chunk: int, data: bytes) -> bytes:
        if policy == "max":
            size = min(chunk_records, largest - chunk * chunk_records)  # the last chunk holds the rest
        else:
            size = -(-n // bucket) * bucket if policy == "bucket" else n
        return n.to_bytes(8, "big") + data + os.urandom((size - n) * RECORD)

    def lay(table: pa.Table) -> pa.Table:
        token = [t for t in table.column("token").to_pylist() if t is not None]  # one row of the directory
        table = table.filter(pc.is_valid(table.column("pids")))
        n = pc.list_value_length(table.column("pids")).to_numpy()
        pid = pc.list_flatten(table.column("pids")).to_numpy()
        order = np.random.default_rng().permutation(len(pid))  # fresh entropy
        pid, x, y = pid[order], *(np.repeat(table.column(c).to_numpy(), n)[order] for c in ("x", "y"))
        own = max(1, -(-len(pid) // chunk_records))
        cuts = [slice(c * chunk_records, (c + 1) * chunk_records) for c in range(chunks if policy == "max" else own)] if token else []
        plain = [body(len(pid[c]), i, _body(pid[c], x[c], y[c])) for i, c in enumerate(cuts)]
        return pa.table({"token": pa.array(token * len(cuts), pa.string()), "chunk": pa.array(range(len(cuts)), pa.int32()), "plain": pa.array(plain, pa.binary())})

    none = F.lit(None).cast("long")
    named = directory.select(F.col("rid").cast("int").alias("rid"), "token", F.lit(None).cast("array<long>").alias("pids"), none.alias("x"), none.alias("y"))
    tasks = max(1, min(k, max(2 * records.sparkSession.sparkContext.defaultParallelism, k * largest * RECORD // TASK_BYTES)))
    dealt = whole.unionByName(named).repartitionById(tasks, F.pmod("rid", F.lit(tasks)))
    rows = dealt.sortWithinPartitions("rid").mapInArrow(lambda batches: runs(batches, "rid", lay), "token string, chunk int, plain binary")
    return cipher.with_key(rows).select("token", "chunk", cipher.seal(F.col("plain"), F.concat_ws(":", "token", "chunk")).alias("body"))


class Server:
    """Holds ciphertexts under tokens; its methods take tokens and ciphertexts only."""

    def __init__(self, store: DataFrame) -> None:
        if store.columns != ["token", "chunk", "body"]:
            raise ValueError("a server holds token, chunk and body")
        self.store = store

    def fetch(self, tokens: DataFrame) -> DataFrame:
        """Bodies of the tokens asked for; up to 1000 of them also prune row groups."""
        wanted = tokens.select("token").distinct()
        few = [r[0] for r in wanted.limit(1001).collect()] if not tokens.isStreaming else []
        if 0 < len(few) <= 1000:  # no body goes through a join
            return self.store.where(F.col("token").isin(few))
        return self.store.join(wanted, "token")

    def fetch_xor(self, choice: DataFrame) -> DataFrame:
        """(qid, token) of a random set -> (qid, chunk, body): exclusive or of the
        chosen bodies. One of two servers that do not talk to each other. Bodies are
        combined where they lie, so each partition sends one for a query and chunk."""

        def combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sums: dict[tuple[int, int], np.ndarray] = {}
            size = 0

            def out() -> pa.RecordBatch:
                return pa.RecordBatch.from_arrays([pa.array([q for q, _ in sums], pa.int64()), pa.array([c for _, c in sums], pa.int32()), pa.array([v.tobytes() for v in sums.values()], pa.binary())], names=["qid", "chunk", "body"])

            for batch in batches:
                for q, c, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                    v = np.frombuffer(body.as_py(), np.uint8)
                    had = sums.get((q, c))
                    if had is None:
                        sums[q, c] = v.copy()
                        size += len(v)
                    elif len(had) >= len(v):
                        had[: len(v)] ^= v
                    else:
                        sums[q, c] = v ^ np.pad(had, (0, len(v) - len(had)))
                if size > 64 << 20:
                    yield out()
                    sums, size = {}, 0
            yield out()

        schema = "qid long, chunk int, body binary"
        partial = self.store.join(choice, "token").select("qid", "chunk", "body").mapInArrow(combine, schema)
        return partial.repartition("qid", "chunk").mapInArrow(combine, schema)


def publish(store: DataFrame, path: str, files: int = 16) -> None:
    """Write what the server gets: (token, chunk, body) in files sorted by token."""
    store.select("token", "chunk", "body").repartitionByRange(files, "token").sortWithinPartitions("token", "chunk").write.mode("errorifexists").parquet(path)


def open_store(spark, path: str) -> Server:
    return Server(spark.read.schema("token string, chunk int, body binary").parquet(path).select("token", "chunk", "body"))


def server_view(server: Server, directory: DataFrame) -> DataFrame:
    """An audit of what the server can learn: names of its columns, equal lengths,
    unique tokens, and the correlation of the tokens' order with the regions' place
    (near zero; the directory is the owner's and only joined here)."""
    sizes = server.store.groupBy("token").agg(F.sum(F.octet_length("body")).alias("n"))
    w = Window.orderBy("token")  # one row a region
    ranked = directory.select("token", "x_lo", F.row_number().over(w).alias("r"))
    return sizes.agg(F.concat_ws(",", F.lit(",".join(server.store.columns))).alias("columns"), F.countDistinct("n").alias("distinct_lengths"), (F.count("*") - F.countDistinct("token")).alias("repeated_tokens")).join(
        ranked.agg(F.count("*").alias("k"), (F.abs(F.coalesce(F.corr("r", "x_lo"), F.lit(0.0))) * F.sqrt(F.count("*")) < 4).alias("unlinked"))
    )


@dataclass
class Client:
    """Holds the directory (regions and tokens) and the key."""

    directory: DataFrame
    cipher: Cipher
    domain: Domain | None = None

    def locate(self, queries: DataFrame) -> DataFrame:
        """(qid, x, y) -> (qid, x, y, token); out of the domain: no row."""
        return range_join(queries, self.directory, self.domain.box).select("qid", "x", "y", "token")

    def locate_1d(self, queries: DataFrame) -> DataFrame:
        """The same for (qid, v): queries and ends of intervals in one sorted pass."""
        runs = self.directory.select(F.col("x_lo").cast("long").alias("v"), F.struct("x_hi", "token").alias("run"))
        at = asof_global(queries.select("qid", (2 * F.col("v")).alias("v"), F.col("v").alias("plain")), runs, "v", "run")
        return at.where(F.col("v") < F.col("run.x_hi")).select("qid", F.col("plain").alias("x"), F.lit(0).cast("long").alias("y"), "run.token")

    def _plain(self, fetched: DataFrame, *columns: str) -> DataFrame:
        return self.cipher.with_key(fetched).select("token", self.cipher.open(F.col("body"), F.concat_ws(":", "token", "chunk")).alias("p"), *columns)

    def open(self, fetched: DataFrame) -> DataFrame:
        """-> (token, pid, x, y), and one row with null pid for a body that was tampered with."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            names = ["token", "pid", "x", "y"]
            for batch in batches:
                for token, p in zip(batch.column(0), batch.column(1), strict=True):
                    if not p.is_valid:
                        yield pa.RecordBatch.from_arrays([pa.array([token.as_py()], pa.string()), *(pa.array([None], pa.int64()),) * 3], names=names)
                        continue
                    rows = _records(p.as_py())
                    for a in range(0, len(rows), 100_000):
                        some = rows[a : a + 100_000]
                        yield pa.RecordBatch.from_arrays([pa.array([token.as_py()] * len(some), pa.string()), *(pa.array(np.ascontiguousarray(some[:, i])) for i in range(3))], names=names)

        return self._plain(fetched).mapInArrow(run, "token string, pid long, x long, y long")

    def answer(self, located: DataFrame, fetched: DataFrame, block: int = 100_000) -> DataFrame:
        """What resolve says of open, without a row for each record: queries travel to
        the body of their token, in blocks, and every body answers its own queries
        where it is opened."""
        q = located.select("token", F.struct("qid", F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y")).alias("q"))
        n = located.count()
        blocks = n // block + 1  # so many queries may ask for one token
        asked = q.groupBy("token", F.pmod(F.xxhash64("q.qid"), F.lit(blocks)).alias("_b")).agg(F.collect_list("q").alias("q")).drop("_b")
        if n <= 100_000:  # so few go to the bodies, not bodies to them
            asked = F.broadcast(asked)
        kind = located.schema["qid"].dataType

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for p, q in zip(batch.column(1), batch.column(2), strict=True):
                    qid, qx, qy = q.values.flatten()
                    n, best = len(qid), [pa.nulls(len(qid), pa.int64())] * 2
                    rows = _records(p.as_py()) if p.is_valid else np.empty((0, 3), np.int64)
                    if len(rows):
                        ids, d2 = nearest(rows[:, 1], rows[:, 2], rows[:, 0], qx.to_numpy(), qy.to_numpy())
                        best = [pa.array(d2), pa.array(ids)]
                    for a in range(0, n, 100_000):
                        yield pa.RecordBatch.from_arrays([qid[a : a + 100_000], *(v[a : a + 100_000] for v in best), pa.array([not p.is_valid] * (min(n, a + 100_000) - a), pa.bool_())], names=["qid", "dist2", "pid", "broken"])

        got = self._plain(fetched.join(asked, "token"), "q").mapInArrow(run, f"qid {kind.simpleString()}, dist2 long, pid long, broken boolean")
        return self._best(got.groupBy("qid").agg(F.min(F.when(F.col("pid").isNotNull(), F.struct("dist2", "pid"))).alias("b"), F.max("broken").alias("broken")).where("broken or b is not null"))

    @staticmethod
    def _best(rows: DataFrame) -> DataFrame:
        return rows.select("qid", F.when(~F.col("broken"), F.col("b.pid")).alias("pid"), F.when(~F.col("broken"), F.col("b.dist2")).alias("dist2"), F.when(F.col("broken"), "tampered").otherwise("ok").alias("status"))

    def resolve(self, located: DataFrame, opened: DataFrame) -> DataFrame:
        """-> (qid, pid, dist2), computed on the client alone."""
        q = located.select("qid", "token", F.col("x").alias("qx"), F.col("y").alias("qy"))
        return self._best(opened.join(q, "token").groupBy("qid").agg(F.min(F.when(F.col("pid").isNotNull(), F.struct(dist2(F.col("x"), F.col("y"), F.col("qx"), F.col("qy")).alias("dist2"), "pid"))).alias("b"), F.max(F.col("pid").isNull()).alias("broken")))


class PrivateNN:
    """Owner's preparation and the client's queries over a partition."""

    def __init__(self, part: Partition, sites: DataFrame, cipher: Cipher | None = None, domain: Domain | None = None, policy: str = "max", chunk_records: int = CHUNK) -> None:
        self.cipher = cipher or Cipher.generate()
        self.directory = issue_tokens(part.regions)
        self.records = elements(part.membership, sites)
        many = F.col("mult") if "mult" in sites.columns else F.size("pids")
        counts = part.membership.join(sites.select("site_id", many.alias("m")), "site_id").groupBy("rid").agg(F.sum("m").alias("n"))
        self.store = settle(seal_elements(places(part.membership, sites), self.directory, self.cipher, policy, chunk_records=chunk_records, counts=counts), "store")
        self.server, self.client = Server(self.store), Client(self.directory, self.cipher, domain)

    def query(self, queries: DataFrame) -> DataFrame:
        """-> (qid, pid, dist2, status): ok, out_of_domain or tampered."""
        located = self.client.locate(queries) if "y" in queries.columns else self.client.locate_1d(queries)
        located = settle(located, "located")
        found = self.client.answer(located, self.server.fetch(located.select("token")))
        return queries.select("qid").join(found, "qid", "left").withColumn("status", F.coalesce("status", F.lit("out_of_domain")))

    def query_hidden(self, queries: DataFrame) -> DataFrame:
        """The same, hiding even the token: two servers each get a random set of
        tokens that differ in the wanted one."""
        located = settle(self.client.locate(queries), "located")
        tokens = self.directory.select("token")
        first = settle(located.select("qid").join(F.broadcast(tokens)).where(F.rand() < 0.5), "choice")  # k tokens for each query
        wanted = located.select("qid", "token")
        second = first.join(wanted, ["qid", "token"], "left_anti").unionByName(wanted.join(first, ["qid", "token"], "left_anti"))
        a, b = self.server.fetch_xor(first), self.server.fetch_xor(second)

        @F.pandas_udf("binary")
        def apart(x: pd.Series, y: pd.Series) -> pd.Series:
            def both(u: bytes | None, v: bytes | None) -> bytes:
                u, v = (np.frombuffer(w or b"", np.uint8) for w in (u, v))
                n = max(len(u), len(v))
                return (np.pad(u, (0, n - len(u))) ^ np.pad(v, (0, n - len(v)))).tobytes()

            return pd.Series([both(u, v) for u, v in zip(x, y, strict=True)])

        pairs = a.withColumnRenamed("body", "wa").join(b.withColumnRenamed("body", "wb"), ["qid", "chunk"], "full")
        fetched = pairs.select("qid", "chunk", apart("wa", "wb").alias("body")).join(wanted, "qid").select("token", "chunk", "body").dropDuplicates(["token", "chunk"])
        return self.client.answer(located, fetched)


def ship_all(points: DataFrame, cipher: Cipher, chunk_records: int = 50_000) -> DataFrame:
    """The baseline: all of the points, sealed in chunks, sent for every query."""
    one = points.select(F.pmod(F.xxhash64("pid"), F.lit(max(1, -(-points.count() // chunk_records)))).cast("int").alias("chunk"), "pid", "x", "y")

    def lay(table: pa.Table) -> pa.Table:
        body = _body(*(table.column(c).to_numpy() for c in ("pid", "x", "y")))
        return pa.table({"chunk": table.column("chunk")[:1], "body": pa.array([table.num_rows.to_bytes(8, "big") + body], pa.binary())})

    whole = [F.col(c).cast("long").alias(c) for c in ("pid", "x", "y")]
    body = one.select("chunk", *whole).groupBy("chunk").applyInArrow(lay, "chunk int, body binary")
    return cipher.with_key(body).select(F.lit("all").alias("token"), "chunk", cipher.seal(F.col("body"), F.concat_ws(":", F.lit("all"), "chunk")).alias("body"))


def ship_all_nn(points: DataFrame, queries: DataFrame, cipher: Cipher | None = None) -> DataFrame:
    """The baseline's answers (qid, pid, dist2): the client opens everything."""
    cipher = cipher or Cipher.generate()
    opened = Client(points.limit(0), cipher).open(ship_all(points, cipher))
    if queries.limit(100_001).count() > 100_000:  # beyond a broadcast: every query looks through a tree
        return exact_nn_tiled(opened, queries)
    q = F.broadcast(queries.select("qid", F.col("x").alias("qx"), F.col("y").alias("qy")))
    return opened.join(q).groupBy("qid").agg(F.min(F.struct(dist2(F.col("x"), F.col("y"), F.col("qx"), F.col("qy")).alias("dist2"), "pid")).alias("b")).select("qid", "b.pid", "b.dist2")


def coverage_violations(queries: DataFrame, regions: DataFrame, membership: DataFrame, sites: DataFrame, truth: DataFrame, domain: Domain) -> DataFrame:
    """Queries whose nearest neighbour is missing from their element."""
    located = range_join(queries, regions, domain.box).select("qid", "rid")
    held = elements(membership, sites).select("rid", "pid")
    return located.join(truth, "qid").join(held, ["rid", "pid"], "left_anti").select("qid")


def knn_in_element(located: DataFrame, opened: DataFrame, n: int) -> DataFrame:
    """The n nearest records of each query's own element: (qid, rank, pid, dist2).
    Only the first is sure to be the nearest of all points, as guaranteed says."""
    q = located.select("qid", "token", F.col("x").alias("qx"), F.col("y").alias("qy"))
    d2 = dist2(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"))
    ranked = opened.where("pid is not null").join(q, "token").select("qid", "pid", d2.alias("dist2")).withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist2", "pid")))
    return ranked.where(F.col("rank") <= n).select("qid", "rank", "pid", "dist2", (F.col("rank") == 1).alias("guaranteed"))


def chunked(rows: DataFrame, column: str, chunk_bytes: int) -> DataFrame:
    """rows with the binary column cut into numbered chunks: (.., chunk, part)."""
    last = F.greatest(F.ceil(F.octet_length(column) / chunk_bytes) - 1, F.lit(0)).cast("int")
    return rows.withColumn("chunk", F.explode(F.sequence(F.lit(0), last))).withColumn("part", F.substring(F.col(column), F.col("chunk") * chunk_bytes + 1, F.lit(chunk_bytes))).drop(column)


def unchunked(rows: DataFrame, keys: list[str], column: str = "body") -> DataFrame:
    """The whole binaries again, in order of their chunks."""
    parts = F.transform(F.array_sort(F.collect_list(F.struct("chunk", F.hex("part").alias("h")))), lambda v: v["h"])
    return rows.groupBy(*keys).agg(F.unhex(F.array_join(parts, "")).alias(column))


def hot_tokens(log: DataFrame, n: int = 1) -> DataFrame:
    """What an observer of requests learns: the tokens fetched most often."""
    return log.groupBy("token").count().orderBy(F.desc("count"), "token").limit(n)


def length_advantage(store: DataFrame) -> DataFrame:
    """How many sizes of elements the server can tell apart, and the advantage in
    telling two random elements by their size."""
    sizes = store.groupBy("token").agg(F.sum(F.octet_length("body")).alias("size")).groupBy("size").agg(F.count("*").alias("n"))
    total = sizes.agg(F.count("*").alias("distinct_lengths"), F.sum("n").alias("all"), F.sum(F.col("n") * F.col("n")).alias("same"))
    return total.select("distinct_lengths", (1 - F.col("same") / (F.col("all") * F.col("all"))).alias("advantage"))
