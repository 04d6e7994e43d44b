"""The shadow-index scheme (an earlier method) and the attack on it.

A client holds an R-tree whose rectangles are encrypted by a homomorphic cipher, and
the encryption function; a server holds the decryption function and answers signs of
differences and disguised distances, but no points. Trees, traversals and attacks
here work on ciphertexts: columns of ring elements, in Arrow batches. The attack
recovers every value by a binary search on signs alone.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privnn.util import settle


@dataclass(frozen=True)
class RingCipher:
    """Integers modulo a secret prime as sums of shares, each times a power of a
    secret number, modulo a public multiple of it: sums and products of
    ciphertexts decrypt to sums and products."""

    secret: int
    modulus: int
    base: int
    shares: int
    seed: int
    inverses: tuple = ()
    powers: tuple = ()

    def __post_init__(self) -> None:
        object.__setattr__(self, "powers", tuple(pow(self.base, i + 1, self.secret) for i in range(self.shares)))
        object.__setattr__(self, "inverses", tuple(pow(self.base, -i, self.secret) for i in range(2 * self.shares + 2)))

    @staticmethod
    def generate(bits: int = 80, shares: int = 2, seed: int = 1) -> RingCipher:
        rng = random.Random(seed)
        secret = rng.getrandbits(bits) | 1 | 1 << (bits - 1)
        while any(pow(a, secret - 1, secret) != 1 for a in (2, 3, 5, 7, 11)):
            secret += 2
        modulus = secret * (rng.getrandbits(bits) | 1 | 1 << (bits - 1))
        return RingCipher(secret, modulus, rng.randrange(2, secret), shares, seed)

    def enc(self, value: int, rng: random.Random) -> list[int]:
        """Random shares that sum to value, each hidden by its power."""
        wide = self.modulus.bit_length() + 64  # so many bits, reduced, are as good as even
        draw = rng.getrandbits
        parts = [draw(wide) % self.modulus for _ in range(self.shares - 1)]
        parts.append((value - sum(parts)) % self.secret + self.secret * (draw(wide) % (self.modulus // self.secret)))
        return [p * q % self.modulus for p, q in zip(parts, self.powers, strict=True)]

    def dec(self, c: list[int]) -> int:
        v = sum(x * self.inverses[i + 1] for i, x in enumerate(c)) % self.secret
        return v - self.secret if v > self.secret // 2 else v

    def add(self, a: list[int], b: list[int]) -> list[int]:
        n = max(len(a), len(b))
        return [((a[i] if i < len(a) else 0) + (b[i] if i < len(b) else 0)) % self.modulus for i in range(n)]

    def times(self, a: list[int], k: int) -> list[int]:
        return [x * k % self.modulus for x in a]

    def sub(self, a: list[int], b: list[int]) -> list[int]:
        if len(a) == len(b):
            m = self.modulus
            return [(x - y) % m for x, y in zip(a, b)]  # noqa: B905  lengths are equal
        return self.add(a, self.times(b, -1))

    def mul(self, a: list[int], b: list[int]) -> list[int]:
        out = [0] * (len(a) + len(b))
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                out[i + j + 1] = (out[i + j + 1] + x * y) % self.modulus
        return out


@dataclass
class SignServer:
    """Holds the decryption function and answers signs; -1 if negative, else 1."""

    cipher: RingCipher
    calls: int = 0

    def sign(self, c: list[int]) -> int:
        self.calls += 1
        return -1 if self.cipher.dec(c) < 0 else 1

    def recode(self, c: list[int], secret: int = 7919) -> int:
        """A decrypted distance in an order-preserving disguise."""
        self.calls += 1
        v = self.cipher.dec(c)
        return v * secret + hash((v, secret)) % (secret // 2)


@dataclass(frozen=True)
class ShadowClient:
    """Holds the encrypted tree and the encryption function, never the decryption
    function: it can add, multiply and encrypt, and must ask for signs."""

    tree: DataFrame
    cipher: RingCipher

    def __post_init__(self) -> None:
        if any(c in self.tree.columns for c in ("x_lo", "x_hi", "y_lo", "y_hi", "x", "y")):
            raise ValueError("a client's tree has no plain coordinates")


def mindist_enc(cipher: RingCipher, server: SignServer, q: list, lo: list, hi: list, rng: random.Random) -> list[int]:
    """Encrypted four times squared distance of an encrypted query to an
    encrypted rectangle; signs come from scrambled differences."""
    total = cipher.enc(0, rng)
    for qi, li, ui in zip(q, lo, hi, strict=True):
        up, low = cipher.sub(ui, qi), cipher.sub(li, qi)
        s, t = (server.sign(cipher.times(x, rng.randrange(1, 1 << 8))) for x in (up, low))
        two = cipher.sub(cipher.add(cipher.times(up, s), cipher.times(low, t)), cipher.sub(ui, li))
        total = cipher.add(total, cipher.mul(two, two))
    return total


def mindist2_x4(q, lo, hi):
    """Column twin of the above on plain values, for one axis: (2 mindist)^2."""
    two = F.abs(q - lo) + F.abs(hi - q) - (hi - lo)
    return two.cast("decimal(19,0)") * two.cast("decimal(19,0)")


ENC = "array<binary>"
SIDES = ("x_lo", "x_hi", "y_lo", "y_hi")


def _out(c: list[int], width: int) -> list[bytes]:
    return [v.to_bytes(width, "big") for v in c]


def _in(c: list[bytes]) -> list[int]:
    return [int.from_bytes(v, "big") for v in c]


def _width(cipher: RingCipher) -> int:
    return (cipher.modulus.bit_length() + 7) // 8


def encrypted(rows: DataFrame, columns: list[str], cipher: RingCipher, seed: int = 17) -> DataFrame:
    """rows with the named whole-number columns encrypted, as c_<name>; the plain ones
    are gone. Shares are drawn anew for every value."""
    rest = [c for c in rows.columns if c not in columns]
    schema = ", ".join([f"{c} {rows.schema[c].dataType.simpleString()}" for c in rest] + [f"c_{c} {ENC}" for c in columns])
    shared = rows.sparkSession.sparkContext.broadcast(cipher)  # a key travels apart from plans and event logs

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cipher = shared.value
        width = _width(cipher)
        for batch in batches:
            values = [batch.column(len(rest) + i).to_pylist() for i in range(len(columns))]
            rng = random.Random(f"{seed}{len(batch)}{[v[:3] for v in values]}")
            made = [pa.array([None if v is None else _out(cipher.enc(int(v), rng), width) for v in column], pa.list_(pa.binary())) for column in values]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(rest)], *made], names=[*rest, *(f"c_{c}" for c in columns)])

    return rows.select(*rest, *[F.col(c).cast("long").alias(c) for c in columns]).mapInArrow(run, schema)


def shadow_tree(tree: DataFrame, cipher: RingCipher) -> DataFrame:
    """An R-tree with encrypted rectangles; structure and pointers stay as they are."""
    return settle(encrypted(tree.select("level", "node_id", "parent_id", "pid", *SIDES), list(SIDES), cipher), "shadow")


def shadow_nn_enc(client: ShadowClient, queries: DataFrame, cipher: RingCipher) -> DataFrame:
    """(qid, x, y) -> (qid, pid, visited, calls): down the encrypted tree, level by
    level. For every entry the client forms the encrypted distance from signs and
    gets it back recoded, so it only ever compares disguised distances: the nearest
    one of each query's rectangles, and for points the answer itself. A rectangle
    stays while its disguised distance is not above the smallest disguised distance
    from the query to the far corner of any rectangle of that query."""
    spark = queries.sparkSession
    tree = client.tree
    shared = spark.sparkContext.broadcast(cipher)  # the map stands for both parties; each call of the server's is counted
    sealed = settle(encrypted(queries.select("qid", "x", "y"), ["x", "y"], cipher), "queries")
    top = tree.agg(F.max("level")).first()[0]
    front = sealed.select("*", F.lit(0).cast("long").alias("node_id"))
    costs = []

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cipher = shared.value
        for batch in batches:
            rng, server = random.Random(len(batch)), SignServer(cipher)
            columns = [batch.column(i).to_pylist() for i in range(batch.num_columns)]
            near, far, calls = [], [], []
            for qx, qy, *bounds in zip(*columns[3:9], strict=True):
                before = server.calls
                q, (xl, xh, yl, yh) = (_in(qx), _in(qy)), map(_in, bounds)
                near.append(server.recode(mindist_enc(cipher, server, list(q), [xl, yl], [xh, yh], rng)))
                total = cipher.enc(0, rng)  # four times the squared distance of the farther corner
                for v, lo, hi in ((q[0], xl, xh), (q[1], yl, yh)):
                    a, b = cipher.sub(v, lo), cipher.sub(hi, v)
                    wide = a if server.sign(cipher.times(cipher.sub(a, b), rng.randrange(1, 1 << 8))) > 0 else b
                    total = cipher.add(total, cipher.times(cipher.mul(wide, wide), 4))
                far.append(server.recode(total))
                calls.append(server.calls - before)
            text = lambda v: pa.array([str(x) for x in v])  # noqa: E731  disguised distances can pass 64 bits
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], text(near), text(far), pa.array(calls, pa.int64())], names=["qid", "kid", "pid", "c_x", "c_y", "near", "far", "calls"])

    for level in range(top - 1, -1, -1):
        kids = tree.where(F.col("level") == level).select(F.col("node_id").alias("kid"), F.col("parent_id").alias("node_id"), "pid", *[f"c_{c}" for c in SIDES])
        seen = front.select("qid", "node_id", "c_x", "c_y").join(kids, "node_id").select("qid", "kid", "pid", "c_x", "c_y", *[f"c_{c}" for c in SIDES])
        scored = settle(seen.mapInArrow(score, f"qid long, kid long, pid long, c_x {ENC}, c_y {ENC}, near string, far string, calls long"), "frontier")
        scored = scored.withColumn("near", F.col("near").cast("decimal(38,0)")).withColumn("far", F.col("far").cast("decimal(38,0)"))
        costs.append(scored.groupBy("qid").agg(F.count("*").alias("visited"), F.sum("calls").alias("calls")))
        bound = scored.groupBy("qid").agg(F.min("far").alias("bound"))
        # the disguise adds less than half a step: a step more than the bound keeps every tie
        front = scored.join(bound, "qid").where(F.col("near") <= F.col("bound") + 7919).select("qid", "c_x", "c_y", F.col("kid").alias("node_id"), "pid", "near")
    best = front.groupBy("qid").agg(F.min(F.struct("near", "pid")).alias("b")).select("qid", "b.pid")
    cost = reduce(DataFrame.unionByName, costs).groupBy("qid").agg(F.sum("visited").alias("visited"), F.sum("calls").alias("calls"))
    return best.join(cost, "qid").select("qid", "pid", "visited", "calls")


def recover_sealed(sealed: DataFrame, column: str, keys: list[str], cipher: RingCipher, lo: int, hi: int, pivot: str = "midpoint", precision: int = 1, seed: int = 5) -> DataFrame:
    """The attack on ciphertexts: keys and an encrypted column -> keys, v, steps,
    calls. The client encrypts pivots and asks for signs of differences; nothing is
    decrypted but by those signs. Values are found in units of 1 / precision, so reals
    of a known precision are recovered too (v is a double then). Map only, all rows at
    once; steps are at most ceil(log2(range)) with midpoints."""
    shared = sealed.sparkSession.sparkContext.broadcast(cipher)
    lo, hi = lo * precision, hi * precision

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cipher = shared.value
        for batch in batches:
            rng, server = random.Random(f"{seed}{len(batch)}"), SignServer(cipher)
            found, steps = [], []
            sign, sub, enc = server.sign, cipher.sub, cipher.enc
            first: dict[int, list[int]] = {}  # pivots of the first steps meet many values: a client encrypts them once
            for c in batch.column(len(keys)).to_pylist():
                a, b, n, held = lo, hi, 0, _in(c)
                while a < b:
                    x = a + (b - a + 1) // 2 if pivot == "midpoint" else rng.randint(a + 1, b)
                    if n < 13 and pivot == "midpoint":
                        sealed_pivot = first.get(x) or first.setdefault(x, enc(x, rng))
                    else:
                        sealed_pivot = enc(x, rng)
                    if sign(sub(held, sealed_pivot)) < 0:
                        b = x - 1
                    else:
                        a = x
                    n += 1
                found.append(a)
                steps.append(n)
            values = pa.array(found, pa.int64()) if precision == 1 else pa.array([v / precision for v in found], pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keys)], values, pa.array(steps, pa.int64())], names=[*keys, "v", "steps"])

    kinds = ", ".join(f"{k} {sealed.schema[k].dataType.simpleString()}" for k in keys)
    return sealed.select(*keys, column).mapInArrow(run, f"{kinds}, v {'long' if precision == 1 else 'double'}, steps long")


def recover_shadow(shadow: DataFrame, cipher: RingCipher, lo: int, hi: int, entries: str = "all", pivot: str = "midpoint") -> DataFrame:
    """(level, node_id, bound, v, steps) of an encrypted tree: points only ('leaf')
    or the rectangles of all entries."""
    some = shadow.where("level = 0") if entries == "leaf" else shadow
    bounds = ("x_lo", "y_lo") if entries == "leaf" else SIDES
    rows = some.select("level", "node_id", F.inline(F.array(*[F.struct(F.lit(c).alias("bound"), F.col(f"c_{c}").alias("c")) for c in bounds])))
    return recover_sealed(rows, "c", ["level", "node_id", "bound"], cipher, lo, hi, pivot)


def recover_query(sealed: DataFrame, cipher: RingCipher, lo: int, hi: int) -> DataFrame:
    """(qid, c_x, c_y) -> (qid, x, y, steps): the same on a query's ciphertext."""
    rows = sealed.select("qid", F.inline(F.array(*[F.struct(F.lit(c).alias("axis"), F.col(f"c_{c}").alias("c")) for c in ("x", "y")])))
    found = recover_sealed(rows, "c", ["qid", "axis"], cipher, lo, hi)
    at = lambda c: F.max(F.when(F.col("axis") == c, F.col("v"))).alias(c)
    return found.groupBy("qid").agg(at("x"), at("y"), F.sum("steps").alias("steps"))


def r_tree(points: DataFrame, fanout: int = 64) -> DataFrame:
    """(pid, x, y) -> (level, node_id, parent_id, x_lo, x_hi, y_lo, y_hi, pid):
    strips of x, runs of y; entries of level 0 are points."""
    n = points.count()
    leaves = max(1, -(-n // fanout))
    strips = max(1, round(leaves**0.5))
    per = -(-n // strips)
    from privnn.operators.nn import global_rank

    ranked = global_rank(points, ["x", "y", "pid"], "rx").withColumn("strip", F.floor((F.col("rx") - 1) / per))
    inner = ranked.withColumn("ry", F.row_number().over(Window.partitionBy("strip").orderBy("y", "x", "pid")) - 1)
    each = -(-per // fanout)
    level = settle(inner.select(F.lit(0).alias("level"), "pid", F.col("pid").alias("node_id"), (F.col("strip") * each + F.floor(F.col("ry") / fanout)).alias("parent_id"), F.col("x").alias("x_lo"), F.col("x").alias("x_hi"), F.col("y").alias("y_lo"), F.col("y").alias("y_hi")), "tree")
    out, number, size = level, 0, strips * each
    while True:
        number += 1
        up = level.groupBy(F.col("parent_id").alias("node_id")).agg(F.min("x_lo").alias("x_lo"), F.max("x_hi").alias("x_hi"), F.min("y_lo").alias("y_lo"), F.max("y_hi").alias("y_hi"))
        last = size <= fanout
        parent = F.lit(None).cast("long") if size <= 1 else F.floor(F.col("node_id") / fanout)
        level = settle(up.select(F.lit(number).alias("level"), F.lit(None).cast("long").alias("pid"), "node_id", parent.alias("parent_id"), "x_lo", "x_hi", "y_lo", "y_hi"), "tree")
        out = out.unionByName(level)
        if size <= 1:
            return settle(out, "tree")
        size = 1 if last else -(-size // fanout)


def shadow_nn(tree: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, pid, dist2, visited): level by level from the root, keeping entries
    whose rectangle may hold the neighbour: nearer than the nearest far corner
    of any rectangle of that query."""
    top = tree.agg(F.max("level")).first()[0]
    front = queries.select("qid", "x", "y", F.lit(0).cast("long").alias("node_id"))
    visited = queries.select("qid", F.lit(0).cast("long").alias("n"))
    for level in range(top - 1, -1, -1):
        kids = tree.where(F.col("level") == level).select(F.col("node_id").alias("kid"), F.col("parent_id").alias("node_id"), "pid", "x_lo", "x_hi", "y_lo", "y_hi")
        seen = front.select("qid", "x", "y", "node_id").join(kids, "node_id")
        near = (mindist2_x4(F.col("x"), F.col("x_lo"), F.col("x_hi")) / 4 + mindist2_x4(F.col("y"), F.col("y_lo"), F.col("y_hi")) / 4).alias("near")
        far = (F.greatest(F.abs(F.col("x") - F.col("x_lo")), F.abs(F.col("x") - F.col("x_hi"))).cast("double") ** 2 + F.greatest(F.abs(F.col("y") - F.col("y_lo")), F.abs(F.col("y") - F.col("y_hi"))).cast("double") ** 2).alias("far")
        scored = settle(seen.select("qid", "x", "y", "kid", "pid", "x_lo", "y_lo", near, far), "frontier")
        visited = visited.unionByName(scored.groupBy("qid").agg(F.count("*").alias("n")))
        bound = scored.groupBy("qid").agg(F.min("far").alias("bound"))
        kept = scored.join(bound, "qid").where(F.col("near") <= F.col("bound") * (1 + 1e-12))
        front = kept.select("qid", "x", "y", F.col("kid").alias("node_id"), "pid", "x_lo", "y_lo")
    d2 = (F.col("x") - F.col("x_lo")) * (F.col("x") - F.col("x_lo")) + (F.col("y") - F.col("y_lo")) * (F.col("y") - F.col("y_lo"))
    best = front.groupBy("qid").agg(F.min(F.struct(d2.alias("dist2"), "pid")).alias("b"))
    return best.join(visited.groupBy("qid").agg(F.sum("n").alias("visited")), "qid").select("qid", "b.pid", "b.dist2", "visited")


def recover_values(values: DataFrame, lo: int, hi: int, pivot: str = "midpoint", cipher: RingCipher | None = None, seed: int = 5) -> DataFrame:
    """(pid, v) -> (pid, v, steps): values are encrypted, then recovered from signs of
    their ciphertexts alone."""
    cipher = cipher or RingCipher.generate()
    spread = values.select("pid", "v").repartition(4 * values.sparkSession.sparkContext.defaultParallelism, "pid")  # files with few row groups would keep most cores idle
    sealed = settle(encrypted(spread, ["v"], cipher), "sealed")
    return recover_sealed(sealed, "c_v", ["pid"], cipher, lo, hi, pivot, seed=seed)
