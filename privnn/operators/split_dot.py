"""The split-dot scheme (an earlier server-side method) and the attack on it.

Tuples and queries become pairs of vectors whose dot products add up to a score
that orders points by nearness. score_form 'distance' keeps r (p.q - |p|^2 / 2);
'dot' keeps p.q only. All heavy work is one matrix product for each Arrow batch.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.util import settle


@dataclass(frozen=True)
class SplitDotKey:
    d: int
    total: int
    m1: np.ndarray
    m2: np.ndarray
    bits: np.ndarray
    left: np.ndarray  # artificial slots of tuples and of queries lie in orthogonal spaces
    right: np.ndarray
    form: str
    seed: int

    @staticmethod
    def generate(d: int, artificial: int = 30, score_form: str = "distance", seed: int = 1) -> SplitDotKey:
        if artificial < 3:
            raise ValueError("at least three artificial slots: one for the norm, two that cancel")
        rng, total = np.random.default_rng(seed), d + artificial
        matrix = lambda: np.linalg.qr(rng.normal(size=(total, total)))[0] * rng.uniform(0.5, 2, total)  # noqa: E731  invertible and well conditioned
        basis = np.linalg.qr(rng.normal(size=(artificial - 1, artificial - 1)))[0]
        half = (artificial - 1) // 2
        return SplitDotKey(d, total, matrix(), matrix(), rng.integers(0, 2, total), basis[:half], basis[half:], score_form, seed)


def _rng(seed: int, ids: np.ndarray) -> np.random.Generator:
    return np.random.default_rng([seed, *(int(v) & 0xFFFFFFFF for v in ids[:4]), len(ids)])


def extend(key: SplitDotKey, v: np.ndarray, is_query: bool, scale: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    out = np.zeros((len(v), key.total))
    out[:, : key.d] = v * scale[:, None] if is_query else v
    if is_query:
        out[:, key.d] = scale if key.form == "distance" else 0
    else:
        out[:, key.d] = -0.5 * (v * v).sum(1)
    basis = key.right if is_query else key.left
    out[:, key.d + 1 :] = rng.normal(size=(len(v), len(basis))) @ basis
    return out


def encrypt(key: SplitDotKey, v: np.ndarray, is_query: bool, scale: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    full = extend(key, v, is_query, scale, rng)
    split = key.bits == (0 if is_query else 1)
    noise = rng.normal(size=full.shape)
    a, b = np.where(split, noise, full), np.where(split, full - noise, full)
    if is_query:
        return a @ np.linalg.inv(key.m1).T, b @ np.linalg.inv(key.m2).T
    return a @ key.m1, b @ key.m2


def decrypt(key: SplitDotKey, a: np.ndarray, b: np.ndarray, is_query: bool = False) -> np.ndarray:
    if is_query:
        x, y = a @ key.m1.T, b @ key.m2.T
    else:
        x, y = a @ np.linalg.inv(key.m1), b @ np.linalg.inv(key.m2)
    split = key.bits == (0 if is_query else 1)
    return np.where(split, x + y, x)[:, : key.d]


def _rows(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(column), -1) if len(column) else np.zeros((0, 0))


def _lists(m: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.arange(0, m.size + 1, max(1, m.shape[1]), dtype=np.int32)), pa.array(m.ravel()))


def _map(df: DataFrame, f, inputs: list[str], names: list[str]) -> DataFrame:
    """Apply f(ids, matrices...) -> matrices to every batch."""
    id_col = inputs[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                ids = batch.column(0).to_numpy(zero_copy_only=False)
                out = f(ids, *(_rows(batch.column(i)) for i in range(1, len(inputs))))
                yield pa.RecordBatch.from_arrays([batch.column(0), *(_lists(m) for m in out)], names=[id_col, *names])

    return df.select(*inputs).mapInArrow(run, f"{id_col} long, " + ", ".join(f"{n} array<double>" for n in names))


def encrypt_tuples(points: DataFrame, key: SplitDotKey) -> DataFrame:
    """(pid, vec) -> (pid, a, b)"""
    return _map(points, lambda ids, v: encrypt(key, v, False, np.ones(len(v)), _rng(key.seed, ids)), ["pid", "vec"], ["a", "b"])


def encrypt_queries(queries: DataFrame, key: SplitDotKey, r: float | str = "random") -> DataFrame:
    """(qid, vec) -> (qid, a, b)"""

    def run(ids, v):
        rng = _rng(key.seed + 1, ids)
        scale = rng.uniform(0.5, 2, len(v)) if r == "random" else np.full(len(v), float(r))
        return encrypt(key, v, True, scale, rng)

    return _map(queries, run, ["qid", "vec"], ["a", "b"])


def decrypt_tuples(enc: DataFrame, key: SplitDotKey) -> DataFrame:
    return _map(enc, lambda ids, a, b: (decrypt(key, a, b),), ["pid", "a", "b"], ["vec"])


def dot(x, y):
    return F.aggregate(F.zip_with(x, y, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)


def split_dot_nn(enc_points: DataFrame, enc_queries: DataFrame, most: int = 20_000) -> DataFrame:
    """The server's answers (qid, pid): the largest preserved score. Every query meets
    every tuple, in parts of about most queries that are broadcast one by one."""
    parts = max(1, -(-enc_queries.count() // most))
    some = [enc_queries.where(F.pmod(F.xxhash64("qid"), F.lit(parts)) == i) for i in range(parts)] if parts > 1 else [enc_queries]
    pairs = [enc_points.join(F.broadcast(q.select("qid", F.col("a").alias("qa"), F.col("b").alias("qb")))) for q in some]
    s = reduce(DataFrame.unionByName, pairs).select("qid", F.struct((dot("a", "qa") + dot("b", "qb")).alias("score"), (-F.col("pid")).alias("n")).alias("s"))
    return s.groupBy("qid").agg(F.max("s").alias("s")).select("qid", (-F.col("s.n")).alias("pid"))


def require_rank(q: np.ndarray, worst: float = 1e8) -> None:
    if np.linalg.cond(q) > worst:
        raise ValueError("the known queries are nearly dependent: draw others")


def fold(queries: np.ndarray, a: np.ndarray, b: np.ndarray, form: str = "dot", scale: np.ndarray | None = None) -> np.ndarray:
    """Known queries and their ciphertexts -> the matrix that takes a tuple's
    ciphertext to its coordinates: no key is needed."""
    q = queries if form == "dot" else np.c_[queries, np.ones(len(queries))]
    r = np.ones(len(queries)) if scale is None else scale
    require_rank(q)
    return np.linalg.pinv(q * r[:, None]) @ np.c_[a, b]


def calibrate(known_point: np.ndarray, queries: np.ndarray, scores: np.ndarray, form: str = "distance") -> np.ndarray:
    """Multipliers r of the queries from one known tuple's scores."""
    base = queries @ known_point - (0.5 * known_point @ known_point if form == "distance" else 0)
    return scores / base


def recover_points(enc: DataFrame, queries: np.ndarray, a: np.ndarray, b: np.ndarray, form: str = "dot", scale: np.ndarray | None = None, folded: bool = True) -> DataFrame:
    """The chosen-plaintext attack on all tuples, (pid, vec): a product for each
    batch, no shuffle. With folded=False every batch solves its own equations."""
    d = queries.shape[1]
    m = fold(queries, a, b, form, scale)

    def run(ids, x, y):
        if folded:
            return ((np.c_[x, y] @ m.T)[:, :d],)
        q = queries if form == "dot" else np.c_[queries, np.ones(len(queries))]
        r = np.ones(len(queries)) if scale is None else scale
        return (np.linalg.lstsq(q * r[:, None], (x @ a.T + y @ b.T).T, rcond=None)[0].T[:, :d],)

    return _map(enc, run, ["pid", "a", "b"], ["vec"])


def single(vec):
    """Coordinates that are known to be 32-bit floats: the nearest such number takes
    away what rounding in the ciphertexts' doubles has left."""
    return F.transform(vec, lambda v: v.cast("float").cast("double"))


def recover_by_norm(scores: np.ndarray, queries: np.ndarray, check_query: np.ndarray, check_score: float) -> np.ndarray:
    """Distance form from only d pairs: p is affine in its squared norm, which
    gives a quadratic; one more score picks the root."""
    u, v = np.linalg.solve(queries, scores), np.linalg.solve(queries, np.ones(len(queries)))
    roots = np.roots([v @ v / 4, u @ v - 1, u @ u])
    points = [u + 0.5 * float(t.real) * v for t in roots]
    return min(points, key=lambda p: abs(p @ check_query - 0.5 * p @ p - check_score))


def recover_points_by_norm(enc: DataFrame, queries: np.ndarray, a: np.ndarray, b: np.ndarray) -> DataFrame:
    """The same for every tuple, (pid, vec): d pairs and one more to pick the root;
    queries has d + 1 rows."""
    d = queries.shape[1]
    require_rank(queries[:d])
    inverse = np.linalg.inv(queries[:d])
    v = inverse @ np.ones(d)

    def run(ids, x, y):
        scores = x @ a.T + y @ b.T
        u = scores[:, :d] @ inverse.T
        # t = |p|^2 solves (v.v / 4) t^2 + (u.v - 1) t + u.u = 0, and p = u + t v / 2
        qa, qb, qc = v @ v / 4, u @ v - 1, (u * u).sum(1)
        root = np.sqrt(np.maximum(qb * qb - 4 * qa * qc, 0))
        options = [u + 0.5 * ((-qb + s * root) / (2 * qa))[:, None] * v for s in (1, -1)]
        miss = [np.abs(p @ queries[d] - 0.5 * (p * p).sum(1) - scores[:, d]) for p in options]
        return (np.where((miss[0] <= miss[1])[:, None], *options),)

    return _map(enc, run, ["pid", "a", "b"], ["vec"])


def tuple_product_gap(points: DataFrame, key: SplitDotKey) -> DataFrame:
    """(n, not_preserved): products of neighbouring tuples' ciphertexts in a batch
    against the tuples' own products."""

    def run(ids, v):
        a, b = encrypt(key, v, False, np.ones(len(v)), _rng(key.seed, ids))
        other = np.roll(np.arange(len(v)), 1)
        return ((np.abs((a * a[other]).sum(1) + (b * b[other]).sum(1) - (v * v[other]).sum(1)))[:, None],)

    gaps = _map(points, run, ["pid", "vec"], ["gap"])
    return gaps.agg(F.count("*").alias("n"), (F.min(F.get("gap", F.lit(0))) > 1e-6).alias("not_preserved"))


def enumerate_all_bits(spark, key: SplitDotKey, points: np.ndarray, a: np.ndarray, b: np.ndarray) -> DataFrame:
    """Every vector of all key.total bits against known pairs of both shares: under a
    right vector each known slot without a split is one linear image of either share.
    Bits of artificial slots, whose plain values nobody knows, fit either way, so the
    vectors that fit best share their known bits: (known_bits, tried)."""
    if key.total > 16:
        raise ValueError("2 ** total bit vectors: toy sizes only")
    full = np.c_[points, -0.5 * (points * points).sum(1)]
    misfit = [np.maximum(*(np.abs(share @ np.linalg.lstsq(share, full[:, [i]], rcond=None)[0] - full[:, [i]]).max() for share in (a, b))) for i in range(full.shape[1])]
    return _fitting_bits(spark, key, misfit)


def enumerate_all_bits_of(points: DataFrame, key: SplitDotKey, fitted: int = 40) -> DataFrame:
    """The same against the pairs of a whole table (pid, vec): images are fitted to the
    pairs of the smallest ids and held against every pair; (known_bits, tried, pairs)."""
    if key.total > 16:
        raise ValueError("2 ** total bit vectors: toy sizes only")
    spark = points.sparkSession
    sealed = settle(_map(points, lambda ids, v: (v, *encrypt(key, v, False, np.ones(len(v)), _rng(key.seed, ids))), ["pid", "vec"], ["vec", "a", "b"]), "pairs")
    some = sealed.orderBy("pid").limit(fitted).collect()
    v, a, b = (np.array([r[c] for r in some]) for c in ("vec", "a", "b"))
    whole = lambda v: np.c_[v, -0.5 * (v * v).sum(1)]
    images = [np.linalg.lstsq(share, whole(v), rcond=None)[0] for share in (a, b)]

    def run(ids, v, a, b):
        off = [np.abs(share @ w - whole(v)) for share, w in zip((a, b), images, strict=True)]
        return (np.maximum(*off),)

    known = key.d + 1
    off = _map(sealed, run, ["pid", "vec", "a", "b"], ["off"])
    *misfit, n = off.agg(*[F.max(F.get("off", F.lit(i))) for i in range(known)], F.count("*")).first()
    return _fitting_bits(spark, key, misfit).withColumn("pairs", F.lit(n).cast("long"))


def _fitting_bits(spark, key: SplitDotKey, misfit: list[float]) -> DataFrame:
    known = len(misfit)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            whole = [[i for i in range(known) if not v >> i & 1] for v in ids]
            residual = [float(max((misfit[i] for i in w), default=0.0)) for w in whole]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(residual), pa.array([len(w) for w in whole])], names=["bits", "residual", "explained"])

    fits = spark.range(2**key.total).withColumnRenamed("id", "bits").mapInArrow(run, "bits long, residual double, explained long")
    best = fits.where("residual < 1e-6").agg(F.max_by("bits", F.struct("explained", F.negative("bits"))).alias("bits"))
    return best.select(F.col("bits").bitwiseAND((1 << known) - 1).alias("known_bits"), F.lit(2**key.total).cast("long").alias("tried"))


def enumerate_bits(spark, key: SplitDotKey, points: np.ndarray, a: np.ndarray) -> DataFrame:
    """The scheme's own security argument, at toy size: try every bit vector and
    see whether known pairs fit one matrix. (bits, residual), best first."""
    if key.total > 12:
        raise ValueError("2 ** total bit vectors: toy sizes only")
    full = np.c_[points, -0.5 * (points * points).sum(1)]
    known = full.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            res = []
            for v in ids:
                use = [i for i in range(known) if not v >> i & 1]
                # slots without a split are a fixed linear image of the ciphertext; fit and measure
                w = np.linalg.lstsq(a, full[:, use], rcond=None)[0] if use else np.zeros((a.shape[1], 0))
                res.append(float(np.abs(a @ w - full[:, use]).max()) if use else 0.0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(res)], names=["bits", "residual"])

    fits = spark.range(2**known).withColumnRenamed("id", "bits").mapInArrow(run, "bits long, residual double")
    free = F.lit(known) - F.bit_count("bits")
    return fits.where("residual < 1e-6").withColumn("explained", free).orderBy(F.desc("explained"), "residual", "bits").limit(1)


def recovery_report(truth: DataFrame, recovered: DataFrame, digits: int = 6) -> DataFrame:
    """Largest and mean coordinate error, share of tuples equal after rounding."""
    e = F.zip_with("vec", "got", lambda x, y: F.abs(x - y))
    rows = truth.join(recovered.withColumnRenamed("vec", "got"), "pid").select(F.array_max(e).alias("worst"), (F.aggregate(e, F.lit(0.0), lambda s, v: s + v) / F.size("vec")).alias("mean"))
    return rows.agg(F.count("*").alias("n"), F.max("worst").alias("max_error"), F.avg("mean").alias("mean_error"), F.avg((F.round("worst", digits) == 0).cast("double")).alias("exact"))
