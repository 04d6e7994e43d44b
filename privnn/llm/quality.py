"""Quality rules: robust multivariate outliers, DataFrame only.

Each document has five statistics (word count, mean word length, shares of
symbols, repeated lines and words in repeated three-word windows), transformed to
tame their tails. For every language and source, for every language and for all,
minimum-covariance-determinant estimates cover the h = (n + 6) / 2 documents whose
scatter has the smallest determinant: four robust starts (medians and quartile
widths; spatial signs; hyperbolic tangents; the central box) take two concentration
steps each, the one with the smallest determinant goes on until no group's
determinant falls by a hundredth any more. A concentration step keeps the h documents nearest by
Mahalanobis distance; the documents at the edge count with the weight that makes
them h, so ties are not cut. Then documents within the 97.5 % quantile of the raw
estimate are estimated once more. Scatter has a small floor on its diagonal, as most
shares are zero in most documents.

Centre and scatter of a language and source lean on its language with the weight of
PRIOR documents, and a language on all documents likewise, so small groups need no
rule of their own. Documents farther than the cutoff are rejected. Quantiles come
from counts of narrow bins, so they need no memory that grows with a group. Tables
of one row a group are broadcast up to BROADCAST groups and joined otherwise.

Defined results: null texts have no words; n_words < 50 always fails; null
language or source is a group of its own; repeated rows get equal results; an
empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from privnn.llm.common import settle

SPACE = r"[\x20\x09-\x0D]"
X = ("x0", "x1", "x2", "x3", "x4")
FLOOR = (0.10, 0.06, 0.04, 0.08, 0.10)  # smallest standard deviation of each statistic
HALF = 1.912  # scatter of the nearest half of 5 normal variables, to that of all
WITHIN, REWEIGHTED = 12.83, 1.056  # quantile 0.975 of chi-squared with 5 degrees of freedom, and the factor of that share
CUTOFF = 35.9  # quantile 1 - 1e-6 of the same
PRIOR = 100  # documents that a parent group's estimate counts for
BROADCAST = 20_000
STARTS = 4
MOMENTS = [f"m{i}" for i in range(5)] + [f"c{i}{j}" for i in range(5) for j in range(i + 1)]


def statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """-> (doc_id, lang, source, n_words, word_chars, n_symbols, n_dup_lines,
    n_repeat_words, n_lines)"""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    words = docs.select(
        F.col(id_col).alias("doc_id"), F.col(lang_col).alias("lang"), F.col(source_col).alias("source"),
        F.array_remove(F.split(text, SPACE + "+"), "").alias("w"),
        F.filter(F.split(text, "\n", -1), lambda line: line.rlike(r"[^\x20\x09-\x0D]")).alias("lines"),
        F.length(F.regexp_replace(text, SPACE + "+", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace(text, r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
    )
    w = F.col("w")
    runs = F.when(F.size(w) >= 3, F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2))))
    hashed = words.select("doc_id", "lang", "source", "word_chars", "n_symbols", F.size("w").cast("long").alias("n_words"), F.size("lines").cast("long").alias("n_lines"), (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"), runs.alias("h"), "w")
    plain = [c for c in hashed.columns if c not in ("h", "w")]
    # only texts with equal hashes are sorted, by the hash and the words themselves
    window = lambda h, i: F.struct(h.alias("h"), F.get(w, i).alias("a"), F.get(w, i + 1).alias("b"), F.get(w, i + 2).alias("c"), i.alias("i"))
    ordered = hashed.select(*plain, F.when(F.size(F.array_distinct("h")) < F.size("h"), F.array_sort(F.transform("h", window))).alias("p"))
    p = F.col("p")
    same = lambda x, i: F.coalesce((F.get(p, i)["h"] == x["h"]) & (F.get(p, i)["a"] == x["a"]) & (F.get(p, i)["b"] == x["b"]) & (F.get(p, i)["c"] == x["c"]), F.lit(False))
    repeated = ordered.select(*plain, F.array_sort(F.transform(F.filter("p", lambda x, i: same(x, i - 1) | same(x, i + 1)), lambda x: x["i"])).alias("r"))
    covered = F.aggregate("r", F.struct(F.lit(-3).alias("last"), F.lit(0).cast("long").alias("n")), lambda a, r: F.struct(r.alias("last"), (a["n"] + F.least(F.lit(3), r - a["last"])).alias("n")), lambda a: a["n"])
    return repeated.select(*plain, F.coalesce(covered, F.lit(0).cast("long")).alias("n_repeat_words"))


def _vector(stats: DataFrame) -> DataFrame:
    n = F.greatest(F.col("n_words"), F.lit(1))
    return stats.select(
        "*",
        (F.col("n_words") < 50).alias("short"),
        F.log1p("n_words").alias("x0"),
        F.log1p(F.col("word_chars") / n).alias("x1"),
        F.sqrt(F.least(F.lit(1.0), F.col("n_symbols") / F.greatest(F.col("word_chars"), F.lit(1)))).alias("x2"),
        F.sqrt(F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1))).alias("x3"),
        F.sqrt(F.col("n_repeat_words") / n).alias("x4"),
    )


def _quantiles(counted: DataFrame, keys: list[str], shares: dict[str, float]) -> DataFrame:
    """(keys, bin, count) -> keys and the first bin at which each share is reached."""
    by_bin = Window.partitionBy(*keys).orderBy("bin")
    run = counted.withColumn("run", F.sum("count").over(by_bin)).withColumn("all", F.sum("count").over(Window.partitionBy(*keys)))
    return run.groupBy(*keys).agg(*[F.min(F.when(F.col("run") >= s * F.col("all"), F.col("bin"))).alias(name) for name, s in shares.items()])


def _small(table: DataFrame, groups: int) -> DataFrame:
    """A table of a few rows a group, broadcast if there are not too many."""
    return F.broadcast(table) if groups <= BROADCAST else table


def _distance(rows: DataFrame, factors: DataFrame) -> DataFrame:
    """Squared Mahalanobis distance d2 by forward substitution in the Cholesky
    factor of each group's scatter; the other columns of factors come along."""
    extra = [c for c in factors.columns if c != "grp" and c not in _FACTOR]
    out, solved = rows.join(factors, "grp"), []
    for i in range(5):
        rest = reduce(lambda a, b: a - b, [F.col(f"l{i}{j}") * solved[j] for j in range(i)], F.col(X[i]) - F.col(f"m{i}"))
        out = out.withColumn(f"z{i}", rest / F.col(f"l{i}{i}"))
        solved.append(F.col(f"z{i}"))
    return out.withColumn("d2", sum((z * z for z in solved), F.lit(0.0))).select(*rows.columns, *extra, "d2")


_FACTOR = [f"m{i}" for i in range(5)] + [f"l{i}{j}" for i in range(5) for j in range(i + 1)]


def _cholesky(moments: DataFrame, factor: float = 1.0) -> DataFrame:
    """Centre and scatter (times factor, floored) -> centre, Cholesky factor and the
    logarithm of the determinant."""
    kept = [c for c in moments.columns if c not in MOMENTS]
    out = moments
    for i in range(5):
        for j in range(i + 1):
            scatter = F.col(f"c{i}{j}") * factor + F.lit(FLOOR[i] ** 2 if i == j else 0.0)
            rest = reduce(lambda a, b: a - b, [F.col(f"l{i}{k}") * F.col(f"l{j}{k}") for k in range(j)], scatter)
            out = out.withColumn(f"l{i}{j}", F.sqrt(F.greatest(rest, F.lit(FLOOR[i] ** 2 * 0.25))) if i == j else rest / F.col(f"l{j}{j}"))
    return out.select(*kept, *_FACTOR, sum((F.log(f"l{i}{i}") for i in range(5)), F.lit(0.0)).alias("logdet"))


def _moments(rows: DataFrame, keys: list[str], weight: Column, of: tuple = X) -> DataFrame:
    """Weighted mean and scatter of columns, one row for the keys."""
    sums = rows.groupBy(*keys).agg(F.sum(weight).alias("_w"), *[F.sum(weight * F.col(x)).alias(f"_s{i}") for i, x in enumerate(of)], *[F.sum(weight * F.col(of[i]) * F.col(of[j])).alias(f"_p{i}{j}") for i in range(5) for j in range(i + 1)])
    mean = lambda i: F.col(f"_s{i}") / F.col("_w")
    return sums.where("_w > 0").select(*keys, *[mean(i).alias(f"m{i}") for i in range(5)], *[(F.col(f"_p{i}{j}") / F.col("_w") - mean(i) * mean(j)).alias(f"c{i}{j}") for i in range(5) for j in range(i + 1)])


def _starts(fit: DataFrame, groups: int) -> DataFrame:
    """(grp, start, factors) of the four robust starts."""
    bins = fit.select("grp", F.explode(F.array(*[F.struct(F.lit(i).alias("dim"), F.floor(F.col(x) * 256).alias("bin")) for i, x in enumerate(X)])).alias("b")).groupBy("grp", "b.dim", "b.bin").count()
    spread = _quantiles(bins, ["grp", "dim"], {"q1": 0.25, "q2": 0.5, "q3": 0.75})
    at = lambda i, c: F.max(F.when(F.col("dim") == i, c))
    middle = settle(spread.groupBy("grp").agg(*[at(i, (F.col("q2") + 0.5) / 256).alias(f"q{i}") for i in range(5)], *[F.greatest(at(i, (F.col("q3") - F.col("q1")) / 256 / 1.349), F.lit(FLOOR[i])).alias(f"s{i}") for i in range(5)]), "medians")
    z = fit.join(_small(middle, groups), "grp").select("grp", *[((F.col(x) - F.col(f"q{i}")) / F.col(f"s{i}")).alias(f"z{i}") for i, x in enumerate(X)])
    size = F.sqrt(sum((F.col(f"z{i}") ** 2 for i in range(5)), F.lit(1e-12)))
    box = F.greatest(*[F.abs(f"z{i}") for i in range(5)])
    forms = [
        z.select("grp", F.lit(1).alias("start"), F.lit(1.0).alias("w"), *[(F.col(f"z{i}") / size).alias(f"z{i}") for i in range(5)]),
        z.select("grp", F.lit(2).alias("start"), F.lit(1.0).alias("w"), *[F.tanh(f"z{i}").alias(f"z{i}") for i in range(5)]),
        z.select("grp", F.lit(3).alias("start"), F.when(box <= 1.5, 1.0).otherwise(0.0).alias("w"), *[f"z{i}" for i in range(5)]),
    ]
    shaped = _moments(reduce(DataFrame.unionByName, forms), ["grp", "start"], F.col("w"), tuple(f"z{i}" for i in range(5)))
    plain = middle.select("grp", F.lit(0).alias("start"), *[F.lit(0.0).alias(f"m{i}") for i in range(5)], *[F.lit(1.0 if i == j else 0.0).alias(f"c{i}{j}") for i in range(5) for j in range(i + 1)])
    # back to the statistics' own units; the box keeps its own centre, the others the medians
    own = F.when(F.col("start") == 3, 1.0).otherwise(0.0)
    units = plain.unionByName(shaped).join(_small(middle, groups), "grp")
    return settle(_cholesky(units.select("grp", "start", *[(F.col(f"q{i}") + own * F.col(f"m{i}") * F.col(f"s{i}")).alias(f"m{i}") for i in range(5)], *[(F.col(f"c{i}{j}") * F.col(f"s{i}") * F.col(f"s{j}")).alias(f"c{i}{j}") for i in range(5) for j in range(i + 1)])), "mcd")


def concentrate(fit: DataFrame, factors: DataFrame, groups: int) -> DataFrame:
    """One concentration step of every (grp, start): moments of the nearest h."""
    keys = ["grp", "start"]
    near = _distance(fit, _small(factors.drop("logdet"), groups)).withColumn("bin", F.floor(F.log1p("d2") * 256))
    by = Window.partitionBy(*keys)
    counts = near.groupBy(*keys, "bin").count().withColumn("run", F.sum("count").over(by.orderBy("bin"))).withColumn("h", F.floor((F.sum("count").over(by) + 6) / 2)).withColumn("h", F.least("h", F.sum("count").over(by)))
    edge = counts.where("run >= h and run - count < h").select(*keys, F.col("bin").alias("edge"), ((F.col("h") - F.col("run") + F.col("count")) / F.col("count")).alias("part"))
    held = near.join(_small(edge, groups), keys).where("bin <= edge")
    return settle(_cholesky(_moments(held, keys, F.when(F.col("bin") == F.col("edge"), F.col("part")).otherwise(1.0)), HALF), "mcd")


def estimates(fit: DataFrame, groups: int, max_steps: int = 30) -> DataFrame:
    """(grp, x0..x4) -> (grp, n, m0.., c00..): reweighted minimum-covariance-
    determinant estimates of every group."""
    factors = _starts(fit, groups)
    for _ in range(2):
        factors = concentrate(fit, factors, groups)
    best = factors.groupBy("grp").agg(F.min_by(F.struct(*[c for c in factors.columns if c != "grp"]), F.struct("logdet", "start")).alias("b")).select("grp", "b.*")
    best = settle(best, "mcd")
    for _ in range(max_steps):
        after = concentrate(fit, best, groups)
        falls = best.alias("a").join(after.select("grp", F.col("logdet").alias("then")), "grp").where("then < logdet - 0.01").limit(1).isEmpty()
        best = after
        if falls:
            break
    within = _distance(fit, _small(best.drop("logdet", "start"), groups)).where(F.col("d2") <= WITHIN)
    moments = _moments(within, ["grp"], F.lit(1.0))
    return settle(moments.join(fit.groupBy("grp").agg(F.count("*").alias("n")), "grp"), "mcd")


def _leaning(own: DataFrame, parent: DataFrame) -> DataFrame:
    """(grp, up, n, moments) leaning on its parent's moments with PRIOR documents,
    as if these had been seen with the parent's centre and scatter."""
    up = parent.select(F.col("grp").alias("up"), *[F.col(c).alias(f"_{c}") for c in MOMENTS])
    share = F.col("n") / (F.col("n") + PRIOR)
    mix = lambda c: share * F.col(c) + (1 - share) * F.col(f"_{c}")
    gap = lambda i: F.col(f"m{i}") - F.col(f"_m{i}")
    both = own.join(up, "up")
    return both.select("grp", *[mix(f"m{i}").alias(f"m{i}") for i in range(5)], *[(mix(f"c{i}{j}") + share * (1 - share) * gap(i) * gap(j)).alias(f"c{i}{j}") for i in range(5) for j in range(i + 1)])


def verdicts(stats: DataFrame, cutoff: float = CUTOFF) -> DataFrame:
    """Settled statistics -> the same rows with base_failed, d2 and kept. d2 is null
    where no document of the language and source has 50 words."""
    lang, source = F.col("lang").cast("string"), F.col("source").cast("string")
    rows = settle(_vector(stats).withColumn("grp", F.to_json(F.array(lang, source))).withColumn("_up", F.to_json(F.array(lang))), "quality")
    long = rows.where("not short")
    fit = settle(long.select(F.explode(F.array("grp", "_up", F.lit("[]"))).alias("grp"), *X), "levels")
    names = settle(long.select("grp", F.col("_up").alias("up")).distinct(), "groups")
    groups = names.count() + names.select("up").distinct().count() + 1
    found = estimates(fit, groups)
    whole = found.where("grp = '[]'")
    middle = _leaning(found.join(names.select(F.col("up").alias("grp")).distinct(), "grp").withColumn("up", F.lit("[]")), whole)
    final = settle(_cholesky(_leaning(found.join(names, "grp"), middle)).drop("logdet"), "factors")
    judged = _distance(rows.select("*"), _small(final, groups))
    rest = rows.join(_small(names.select("grp"), groups), "grp", "left_anti").withColumn("d2", F.lit(None).cast("double"))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    both = judged.unionByName(rest.select(*judged.columns)).withColumn("base_failed", failed)
    return both.withColumn("kept", ~F.col("base_failed") & (F.coalesce("d2", F.lit(0.0)) <= cutoff)).drop("grp", "_up")


def op4_quality_rules(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    stats = settle(statistics(docs), "statistics")
    return verdicts(stats).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "d2")
