"""Secret scans: fixed patterns and character Markov models, DataFrame only.

Two first-order Markov models, of random strings and of ordinary identifiers,
are trained from labelled samples. Every run of at least LEAST key characters is
compared by its log-likelihood ratio for each character; the threshold follows from
the labelled samples of similar length: half-way between what nearly all ordinary
ones stay below and what nearly all random ones exceed, and never below the former.
The fixed patterns (assignments, access keys, long hex runs) are always reported;
of a run they touch, the parts they leave uncovered are compared. Runs of under
LEAST characters are too short to tell and only found by the fixed patterns.

Defined results: null and empty texts have no spans; repeated rows get equal
results; an empty table gives an empty result (the models then know built-in
samples only). Positions are code points, ends exclusive. Columns other than the id
and the text are ignored, whatever their names.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# fixed patterns of the base scan
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
LEAST = 12
RUN = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{12,}+={0,2}"
LENGTHS = (16, 20, 24, 32)  # where the groups of similar length end
KINDS = ("assign", "access", "hex", "random")
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-"
STATES = len(ALPHABET) + 1

SPAN = "array<struct<start:bigint,kind:int,end:bigint>>"


def _codes(token: Column) -> Column:
    """Numbers 1.. of the token's characters in ALPHABET, 0 for others."""
    place = ["0"] * 129
    for i, c in enumerate(ALPHABET):
        place[ord(c)] = str(i + 1)
    table = F.split(F.lit(",".join(place)), ",").cast("array<int>")
    return F.transform(F.split(token, ""), lambda c: F.get(table, F.least(F.ascii(c), F.lit(128))))


def random_samples(spark, n: int = 3000) -> DataFrame:
    """Labelled random strings (label 1) of 12 to 48 characters: base64, letters and
    digits, letters, hex, lower-case and upper-case keys."""
    text = F.col("id").cast("string")
    long = F.concat(F.base64(F.unhex(F.sha2(text, 512))), F.base64(F.unhex(F.sha2(F.concat(text, F.lit("b")), 512))))
    plain = F.regexp_replace(long, "[+/=]", "")
    size = (12 + F.pmod(F.xxhash64("id"), F.lit(37))).cast("int")
    kinds = F.array(*[F.substring(k, F.lit(1), size) for k in (F.regexp_replace(long, "=", ""), plain, F.regexp_replace(plain, "[0-9]", ""), F.sha2(text, 256), F.lower(plain), F.regexp_replace(plain, "[a-z]", ""))])
    return spark.range(n).select(F.explode(kinds).alias("token"), F.lit(1).alias("label"))


# fixed values: words of ordinary identifiers in source code, paths and addresses
CODE = "get set user name file path index value count list table server client request response config update delete create http https www com org html image static assets version build test main local source default number string object array option handler manager service 2019 2024 01 10 v2 200 404 1024"


def ordinary_samples(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_docs: int = 200, max_chars: int = 20_000) -> DataFrame:
    """Words of at most max_docs documents of up to max_chars characters (chosen by
    a hash of the id), and identifiers and paths made of neighbouring words and of
    words of source code, numbers and lines of marks, as label 0; words with digits are
    left out, as they may be secrets."""
    some = docs.select(F.col(id_col).alias("_i"), F.col(text_col).cast("string").alias("t")).where(F.length("t") <= max_chars)
    ids = some.select("_i").orderBy(F.xxhash64("_i"), "_i").limit(max_docs).distinct()  # ids alone are sorted
    texts = some.join(F.broadcast(ids), "_i", "left_semi").limit(2 * max_docs)
    code = docs.sparkSession.range(400).select(F.array_sort(F.transform(F.split(F.lit(CODE), " "), lambda w: F.struct(F.xxhash64(w, "id").alias("h"), w.alias("w")))).alias("s")).select(F.transform("s", lambda x: x["w"]).alias("w"))
    words = texts.select(F.regexp_extract_all("t", F.lit(r"(?<![0-9A-Za-z+/_-])[A-Za-z]{3,}(?![0-9A-Za-z+/_-])"), F.lit(0)).alias("w")).unionByName(code)
    parts = words.select("w", F.filter(F.arrays_zip("w", F.slice("w", 2, 1 << 30), F.slice("w", 3, 1 << 30)), lambda p: p["2"].isNotNull()).alias("p"))
    joined = lambda *c: F.transform("p", lambda p: F.concat(*[x(p) if callable(x) else F.lit(x) for x in c]))
    one, two, three = (lambda p: p["w"]), (lambda p: p["1"]), (lambda p: p["2"])
    up = lambda f: lambda p: F.initcap(f(p))
    made = parts.select(F.explode(F.concat("w", joined(one, "_", two), joined(one, up(two), "2"), joined(one, "-", two, "-10"), joined(one, up(two), up(three)), joined("/", one, "/", two, "/", three), joined(one, "_", two, "_", three), F.transform(joined(one, "_", two, "_", three), F.upper))).alias("token"))
    digits = F.regexp_replace(F.sha2(F.concat(F.lit("n"), F.col("id").cast("string")), 512), "[a-f]", "")
    size = (12 + F.pmod(F.xxhash64("id"), F.lit(20))).cast("int")
    lines = F.array(*[F.rpad(F.lit(""), size, F.lit(c)) for c in ("-", "_", "+-", "/", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789")])
    numbers = docs.sparkSession.range(2000).select(F.explode(F.concat(F.array(F.substring(digits, F.lit(1), size)), F.when(F.col("id") < 40, lines).otherwise(F.slice(lines, 1, 0)))).alias("token"))
    return made.unionByName(numbers).select("token", F.lit(0).alias("label"))


@dataclass(frozen=True)
class Models:
    """ratios of all transitions, and thresholds for each character by length."""

    ratios: list[float]
    thresholds: list[float]


def _group(size: Column) -> Column:
    """The group of similar length, from 0."""
    return sum((F.when(size >= n, 1).otherwise(0) for n in LENGTHS), F.lit(0))


def train(samples: DataFrame, false_alarms: float = 1e-4, missed: float = 0.01) -> Models:
    """(token, label) -> add-half smoothed log-likelihood ratios and thresholds."""
    codes = samples.where("token is not null").select("label", _codes(F.col("token")).alias("c"))
    pairs = codes.select("label", F.explode(F.zip_with(F.concat(F.array(F.lit(0)), "c"), F.col("c"), lambda a, b: a * STATES + b)).alias("pair"))
    counts = [[0.5] * (STATES * STATES) for _ in (0, 1)]
    for label, pair, n in pairs.where("pair is not null").groupBy("label", "pair").count().collect():  # at most 2 * STATES ** 2 rows
        counts[int(label)][int(pair)] += n
    ratios = []
    for a in range(STATES):
        sums = [sum(c[a * STATES : (a + 1) * STATES]) for c in counts]
        ratios += [math.log(counts[1][a * STATES + b] / sums[1]) - math.log(counts[0][a * STATES + b] / sums[0]) for b in range(STATES)]
    for b in range(STATES):  # what is outside the alphabet speaks for neither
        ratios[b * STATES] = 0.0
    size = F.length("token")
    scored = samples.where(size >= LEAST).select("label", _group(size).alias("g"), (ratio(F.col("token"), ratios) / size).alias("r"))
    found = {(r[0], r[1]): r for r in scored.groupBy("label", "g").agg(F.percentile_approx("r", 1 - false_alarms, 20_000), F.percentile_approx("r", missed, 1000), F.count("*")).collect()}
    thresholds, floor = [], 0.0
    for g in reversed(range(len(LENGTHS) + 1)):  # a group without samples takes its longer neighbour's threshold
        ordinary, random = found.get((0, g)), found.get((1, g))
        low = max(0.0, ordinary[2]) if ordinary else floor
        floor = max(low + 0.02, (low + random[3]) / 2) if random else low + 0.02
        thresholds.append(floor)
    return Models(ratios, thresholds[::-1])


def _located(text: Column, pattern: str, kind: int, group: int = 0) -> Column:
    """Spans of all matches with the text of the group, from what stands between
    the matches: an array of (start, kind, end, found)."""
    parts = F.arrays_zip(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("m"), F.regexp_extract_all(text, F.lit(pattern), F.lit(group)).alias("g"), F.split(text, pattern, -1).alias("s"))
    start = F.expr("cast(0 as bigint)")
    none = F.expr("cast(array() as array<struct<start:bigint,kind:int,end:bigint,found:string>>)")

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + F.length(x["s"])
        end = begin + F.length(x["m"])
        found = F.struct(begin.alias("start"), F.lit(kind).alias("kind"), end.alias("end"), x["g"].alias("found"))
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(found)).alias("out"))

    whole = F.filter(parts, lambda x: x["m"].isNotNull())
    return F.when(text.rlike(pattern), F.aggregate(whole, F.struct(start.alias("at"), none.alias("out")), step, lambda a: a["out"])).otherwise(none)


def ratio(token: Column, ratios: list[float]) -> Column:
    """Log-likelihood ratio of a token, random over ordinary."""
    table = F.split(F.lit(",".join(f"{r:.5f}" for r in ratios)), ",").cast("array<double>")
    zero = F.struct(F.lit(0).alias("p"), F.lit(0.0).alias("sum"))
    return F.aggregate(_codes(token), zero, lambda a, c: F.struct(c.alias("p"), (a["sum"] + F.get(table, a["p"] * STATES + c)).alias("sum")), lambda a: a["sum"])


def _fresh(columns: list[str], *names: str) -> list[str]:
    """The names, longer where a column has them already."""
    taken, out = {c.lower() for c in columns}, []
    for n in names:
        while n.lower() in taken:
            n += "_"
        out.append(n)
    return out


def scan(docs: DataFrame, models: Models, id_col: str = "doc_id", text_col: str = "text", names: tuple[str, str] = ("_base", "_added")) -> DataFrame:
    """docs' columns and two arrays of (start, kind, end) by start, then kind: the
    fixed patterns' spans and those the models add; kinds are numbers in KINDS."""
    c0, c1, c2, c3 = _fresh([*docs.columns, *names], "_assign", "_access", "_hex", "_runs")
    bare = lambda spans: F.transform(spans, lambda x: F.struct(x["start"], x["kind"], x["end"]))
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    located = docs.select(
        "*",
        F.filter(_located(text, ASSIGN, 0, 2), lambda x: F.length(x["found"]) >= 6).alias(c0),
        _located(text, ACCESS, 1).alias(c1),
        _located(text, HEX, 2).alias(c2),
        _located(text, RUN, 3).alias(c3),
    )
    based = located.select(*docs.columns, F.array_sort(F.concat(bare(F.col(c0)), bare(F.col(c1)), bare(F.col(c2)))).alias(names[0]), c3)
    limits = F.array(*[F.lit(t) for t in models.thresholds])

    def free(x: Column) -> Column:
        """What the fixed patterns leave of a run: (start, kind, end, found)."""
        part = lambda a, b: F.struct(a.alias("start"), F.lit(3).alias("kind"), b.alias("end"), F.substring(x["found"], (a - x["start"] + 1).cast("int"), F.greatest(b - a, F.lit(0)).cast("int")).alias("found"))
        none = F.slice(F.array(part(x["start"], x["end"])), 1, 0)
        over = F.filter(F.col(names[0]), lambda b: (b["start"] < x["end"]) & (x["start"] < b["end"]))
        begin = F.struct(x["start"].alias("at"), none.alias("out"))
        step = lambda acc, b: F.struct(F.greatest(acc["at"], b["end"]).alias("at"), F.when(b["start"] > acc["at"], F.concat(acc["out"], F.array(part(acc["at"], b["start"])))).otherwise(acc["out"]).alias("out"))
        cut = F.aggregate(over, begin, step, lambda a: F.when(a["at"] < x["end"], F.concat(a["out"], F.array(part(a["at"], x["end"])))).otherwise(a["out"]))
        return F.when(F.size(over) > 0, cut).otherwise(F.array(part(x["start"], x["end"])))

    def secret(x: Column) -> Column:
        size = F.length(x["found"])
        return (size >= LEAST) & (ratio(x["found"], models.ratios) >= F.get(limits, _group(size)) * size)

    return based.select(*docs.columns, names[0], bare(F.filter(F.flatten(F.transform(c3, free)), secret)).alias(names[1]))


def _joined(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["start"].cast("string"), x["end"].cast("string"))), ",")


def report(scanned: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """-> (doc_id, n_assign, n_access, n_hex, n_random, base_sha256, spans)"""
    count = lambda k: F.size(F.filter("_base", lambda x: x["kind"] == k)).cast("long")
    return scanned.select(
        F.col(id_col).alias("doc_id"), count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(_joined(F.col("_base")), 256).alias("base_sha256"),
        _joined(F.array_sort(F.concat("_base", "_added"))).alias("spans"), F.size("_added").cast("long").alias("n_random"),
    )


def redact(docs: DataFrame, models: Models, id_col: str = "doc_id", text_col: str = "text", length_col: str | None = None, mark: str = "[secret]") -> DataFrame:
    """docs with every span replaced by mark, overlapping spans by one; no row
    goes. length_col, if named, gets the new length of changed texts."""
    base, added, every, new_text = _fresh(docs.columns, "_base", "_added", "_every", "_new")
    spans = scan(docs, models, id_col, text_col, (base, added)).withColumn(every, F.array_sort(F.concat(base, added)))
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    begin = F.struct(F.expr("cast(0 as bigint)").alias("at"), F.lit("").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        more = F.when(x["start"] >= acc["at"], F.concat(acc["out"], F.substring(text, (acc["at"] + 1).cast("int"), (x["start"] - acc["at"]).cast("int")), F.lit(mark))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), more.alias("out"))

    clean = F.aggregate(every, begin, step, lambda a: F.concat(a["out"], F.substring(text, (a["at"] + 1).cast("int"), F.lit(2147483647))))
    changed = F.size(every) > 0
    new = spans.withColumn(new_text, F.when(changed, clean).otherwise(F.col(text_col)))
    out = [F.col(new_text).alias(c) if c == text_col else F.when(changed, F.length(new_text).cast(docs.schema[c].dataType)).otherwise(F.col(c)).alias(c) if c == length_col else F.col(c) for c in docs.columns]
    return new.select(*out)


def train_on(docs: DataFrame) -> Models:
    return train(random_samples(docs.sparkSession).unionByName(ordinary_samples(docs)))


def op2_secret_scans(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return report(scan(docs.select("doc_id", "text"), train_on(docs)))
