"""Toxicity by a subsequence string-kernel support vector machine.

The kernel of two words counts the character triples they share as subsequences,
each weighted by a decay for every character it spans, so gapped and
inserted-character spellings stay close to the plain word. Landmarks from the
training words, picked by pivoted incomplete Cholesky, give a Nystroem feature
space; a linear squared-hinge machine is fitted there. As kernel and machine are
linear in the weights of triples, the trained machine folds into one table of
triple weights, and scoring a word costs a few look-ups whatever the number of
landmarks.

Training is by labelled texts: words of toxic texts start as positive where
their document counts speak for toxicity, words of other texts are negative; then
machine and positive words are fitted in turn, with the highest-scoring negative
words added. A logistic fit on a text's three highest word scores gives the score.

A shared triple may span up to SPAN characters, so two characters may stand between
any two letters; a token with marks inside is also read without them, where gaps of
marks of any width cost nothing. Runs of at least three single-character tokens and
two neighbouring tokens of two or three characters are also read as one word, so a
split spelling meets the whole one. A token of over 24 characters counts as
overlapping windows of 24: a triple spans less than a window's overlap, so none is
lost. Every token of
every text is scored. Defined results: null and empty texts get the score of a
text without words; without positive and negative training labels every score is
0; repeated rows get equal results; an empty table gives an empty result. Columns
other than the id and the text are never inputs.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.llm.common import crc_of_id

ALPHABET = 64
SPAN = 8
WIDE = 24
DECAY = 0.6
TOP = 3
EDGE = ".,;:!?#*$%&|<>()[]{}\"'"
MARKS = re.compile(r"[^\w]|_")


def tokens_of(text: str | None) -> list[str]:
    plain = [t.strip(EDGE) or t for t in (text or "").lower().split()]
    joined = [a + b for a, b in zip(plain, plain[1:], strict=False) if 2 <= len(a) <= 3 and 2 <= len(b) <= 3]
    plain += [bare for t in plain if not t.isalnum() and len(bare := MARKS.sub("", t)) >= 3] + joined if plain else []
    if plain and max(map(len, plain)) > WIDE:
        plain = [t[i : i + WIDE] for t in plain for i in ([0] if len(t) <= WIDE else range(0, len(t) - WIDE // 2, WIDE // 2))]
    if plain and " " in (text or ""):
        run: list[str] = []
        spelled = []
        for t in [*plain, "  "]:
            if len(t) == 1:
                run.append(t[0])
            elif run:
                if len(run) >= 3:
                    word = "".join(run)
                    spelled += [word[i : i + WIDE] for i in range(0, max(1, len(word) - WIDE // 2), WIDE // 2)]
                run = []
        plain += spelled
    return plain


def _codes(words: list[str], width: int) -> np.ndarray:
    """0 for padding, letters and digits their own codes, others shared ones."""
    points = np.array(words, f"U{width}").view(np.uint32).reshape(len(words), width)
    table = np.zeros(128, np.int64)
    table[97:123] = np.arange(1, 27)
    table[48:58] = np.arange(27, 37)
    low = np.minimum(points, 127)
    other = points.astype(np.int64)
    inner = np.where(points == 0, 0, np.where((points < 128) & (table[low] > 0), table[low], other % (ALPHABET - 2 - 37) + 37))
    codes = np.zeros((len(words), width + 2), np.int64)  # the word's edges are characters too
    codes[:, 0] = ALPHABET - 2
    codes[:, 1:-1] = inner
    codes[np.arange(len(words)), (points > 0).sum(1) + 1] = ALPHABET - 1
    return codes


def _gaps() -> list[tuple[int, int]]:
    return [(j, k) for k in range(2, SPAN) for j in range(1, k)]


def triples(words: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(positions in words, triple numbers, weights) of words of similar length;
    weights are normalised by the word's length and zero where no triple is."""
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    order = np.argsort(sizes, kind="stable")
    low = 0
    for width in (4, 6, 8, 10, 13, 17, WIDE):
        high = int(np.searchsorted(sizes[order], width, side="right"))
        at, low = order[low:high], high
        for i in range(0, len(at), 1 << 13):
            some = at[i : i + (1 << 13)]
            codes = _codes([words[j] for j in some], width)
            full = width + 2
            numbers, weights = [], []
            for j, k in _gaps():
                if k >= full:
                    continue
                a, b, c = codes[:, : full - k], codes[:, j : full - k + j], codes[:, k:]
                numbers.append((a * ALPHABET + b) * ALPHABET + c)
                weights.append(np.where(c > 0, DECAY ** (k - 2), 0.0))
            number, weight = np.concatenate(numbers, 1), np.concatenate(weights, 1)
            norm = np.sqrt((weight**2).sum(1, keepdims=True))
            yield some, number, weight / np.maximum(norm, 1.0)


def sparse(words: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
    out: list = [None] * len(words)
    for at, number, weight in triples(words):
        for i, n, w in zip(at, number, weight, strict=True):
            out[i] = (n[w > 0], w[w > 0])
    return out


def kernel(left: list[str], right: list[str]) -> np.ndarray:
    """The matrix of kernel values; right is expanded once per triple table."""
    index: dict[int, int] = {}
    rows = sparse(right)
    for n, _ in rows:
        for v in n.tolist():
            index.setdefault(v, len(index))
    dense = np.zeros((len(index) + 1, len(right)), np.float32)
    for c, (n, w) in enumerate(rows):
        np.add.at(dense[:, c], [index[v] for v in n.tolist()], w)
    place = np.full(ALPHABET**3, len(index), np.int64)
    for v, i in index.items():
        place[v] = i
    out = np.zeros((len(left), len(right)), np.float32)
    for at, number, weight in triples(left):
        for i in range(0, len(at), 256):
            out[at[i : i + 256]] = np.einsum("nt,ntr->nr", weight[i : i + 256].astype(np.float32), dense[place[number[i : i + 256]]])
    return out


def landmarks(pool: list[str], most: int) -> list[str]:
    """Greedy pivots of an incomplete Cholesky factorisation of the pool's kernel."""
    k = kernel(pool, pool).astype(np.float64)
    left, parts, chosen = np.diag(k).copy(), [], []
    for _ in range(min(most, len(pool))):
        p = int(left.argmax())
        if left[p] < 1e-6:
            break
        column = k[:, p] - sum((f * f[p] for f in parts), np.zeros(len(pool)))
        factor = column / np.sqrt(left[p])
        parts.append(factor)
        left = np.maximum(left - factor**2, 0)
        left[p] = 0
        chosen.append(pool[p])
    return chosen


def squared_hinge(z: np.ndarray, y: np.ndarray, weight: np.ndarray, cost: float = 10.0, rounds: int = 30) -> tuple[np.ndarray, float]:
    """Linear machine by Newton steps on the primal; y in -1, 1."""
    x = np.c_[z, np.ones(len(z))]
    keep = np.r_[np.ones(z.shape[1]), 1e-3]
    w = np.zeros(x.shape[1])
    cost_of = lambda v: 0.5 * (keep * v * v).sum() + 0.5 * (cost * weight * np.maximum(0, 1 - y * (x @ v)) ** 2).sum()
    now = cost_of(w)
    for _ in range(rounds):
        active = y * (x @ w) < 1
        xa, c = x[active], cost * weight[active]
        aim = np.linalg.solve((xa * c[:, None]).T @ xa + np.diag(keep), (xa * c[:, None]).T @ y[active])
        step = 1.0
        while step > 1e-3 and (then := cost_of(w + step * (aim - w))) > now:
            step /= 2
        if step <= 1e-3 or now - then < 1e-6 * now:
            break
        w, now = w + step * (aim - w), then
    return w[:-1], float(w[-1])


@dataclass
class Machine:
    table: np.ndarray  # weights of triples
    bias: float
    logistic: np.ndarray  # of 1 and the top word scores

    def word_scores(self, words: list[str]) -> np.ndarray:
        out = np.full(len(words), self.bias, np.float32)
        for at, number, weight in triples(words):
            out[at] += (self.table[number] * weight).sum(1)
        return out

    def top(self, texts: list[str | None]) -> np.ndarray:
        """The highest word scores of each text, -1.5 where there are fewer words."""
        vocabulary: dict[str, int] = {}
        add = vocabulary.setdefault
        ids = [np.fromiter((add(w, len(vocabulary)) for w in tokens_of(t)), np.int64) for t in texts]
        scores = self.word_scores(list(vocabulary)) if vocabulary else np.empty(0, np.float32)
        out = np.full((len(texts), TOP), -1.5)
        for i, own in enumerate(ids):
            s = scores[own]
            if len(s) > TOP:
                s = np.partition(s, len(s) - TOP)[-TOP:]
            out[i, : len(s)] = np.sort(s)[::-1]
        return np.clip(out, -1.5, 1.5)

    def scores(self, texts: list[str | None]) -> np.ndarray:
        if not texts:
            return np.empty(0)
        z = np.c_[np.ones(len(texts)), self.top(texts)] @ self.logistic
        return 1 / (1 + np.exp(-np.clip(z, -50, 50)))


def _logistic(x: np.ndarray, y: np.ndarray, rounds: int = 100) -> np.ndarray:
    """Ridge-penalised logistic weights by damped Newton steps, none of the
    scores' negative."""
    x = np.c_[np.ones(len(x)), x]
    ridge = np.r_[1e-2, np.full(x.shape[1] - 1, 0.1)]
    w, free = np.zeros(x.shape[1]), np.ones(x.shape[1], bool)
    loss = lambda v: np.logaddexp(0, -np.where(y > 0, 1, -1) * (x @ v)).sum() + 0.5 * (ridge * v * v).sum()
    while True:
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(x @ w, -50, 50)))
            h = (x[:, free] * (p * (1 - p))[:, None]).T @ x[:, free] + np.diag(ridge[free])
            step = np.zeros(len(w))
            step[free] = np.linalg.solve(h, (x.T @ (y - p) - ridge * w)[free])
            size = 1.0
            while size > 1e-4 and loss(w + size * step) > loss(w):
                size /= 2
            w = w + size * step
            if size <= 1e-4 or np.abs(step).max() < 1e-6:
                break
        bad = (w < 0) & (np.arange(len(w)) > 0)
        if not bad.any():
            return w
        free &= ~bad
        w[bad] = 0


def spellings(word: str, rng: np.random.Generator) -> list[str]:
    """Gapped and inserted-character forms of a word, as evasive writers use."""
    letters = "abcdefghijklmnopqrstuvwxyz"
    at, mark = int(rng.integers(1, len(word))), ".-*_~"[int(rng.integers(5))]
    return [mark.join(word), word[:at] + mark + word[at:], word[:at] + letters[int(rng.integers(26))] + word[at:], word[:at] + word[at - 1] + word[at:], "x".join(word)]


def train(rows: list[tuple[str, int]], most_landmarks: int = 480, rounds: int = 3, seed: int = 3) -> Machine:
    """(text, label) pairs -> the machine."""
    rng = np.random.default_rng(seed)
    rows = sorted({t: v for t, v in rows}.items())  # a copied text counts once
    texts, y = [t for t, _ in rows], np.array([int(v) for _, v in rows])
    empty = Machine(np.zeros(ALPHABET**3, np.float32), -1.0, np.array([-50.0, 0, 0, 0]))
    if not len(y) or y.min() == y.max():
        return empty
    bags = [set(tokens_of(t)) for t in texts]
    in_bad, in_good = Counter(), Counter()
    for b, v in zip(bags, y, strict=True):
        (in_bad if v else in_good).update(w for w in b if len(w) >= 3)
    bad, good = int(y.sum()), int((1 - y).sum())

    def evidence(w: str) -> float:
        """Signed likelihood-ratio statistic of the word's document counts."""
        a, c = in_bad[w], in_good[w]
        if a / bad <= c / good:
            return -1.0
        p = (a + c) / (bad + good)
        term = lambda k, n, q: (k * np.log(k / (n * q)) if k else 0.0) + ((n - k) * np.log((n - k) / (n * (1 - q))) if n > k and q < 1 else 0.0)
        return 2 * (term(a, bad, p) + term(c, good, p))

    ranked = sorted(((evidence(w), w) for w in in_bad), reverse=True)
    proof = {w: e for e, w in ranked}
    # four or more words of exactly the same toxic texts come from a copied passage, which proves nothing
    where: dict[str, list[int]] = {}
    for i in np.flatnonzero(y):
        for w in bags[i]:
            where.setdefault(w, []).append(i)
    together = Counter(tuple(v) for v in where.values() if len(v) > 1)
    proof = {w: 0.0 if together[tuple(where[w])] >= 4 else e for w, e in proof.items()}
    clean = lambda w: in_good[w] * bad <= 0.05 * in_bad[w] * good
    positive = {w for w, e in proof.items() if e > 16 and clean(w)} or {w for _, w in ranked[: max(1, bad // 2)]}
    common = [w for w, _ in in_good.most_common(1500)]
    rare = sorted(in_good)
    negative = list(dict.fromkeys([*common, *rng.permutation(np.array(rare, object))[:3000].tolist()]))
    machine = empty
    for _ in range(rounds):
        negative = [w for w in negative if w not in positive]
        seeds = sorted(positive)
        seeds += sorted({v[:WIDE] for w in seeds for v in spellings(w, rng)} - set(in_good) - positive)
        pool = [*rng.permutation(np.array(seeds, object))[:600].tolist(), *rng.permutation(np.array(negative, object))[:700].tolist()]
        marks = landmarks(pool, most_landmarks)
        if not marks:
            return empty
        km = kernel(marks, marks).astype(np.float64)
        values, vectors = np.linalg.eigh((km + km.T) / 2)
        good_values = values > 1e-6 * max(values.max(), 1e-9)
        root = vectors[:, good_values] / np.sqrt(values[good_values])
        words = [*seeds, *negative]
        z = kernel(words, marks) @ root
        sign = np.r_[np.ones(len(seeds)), -np.ones(len(negative))]
        often = np.log1p(np.array([in_good[v] for v in negative], float))  # words of many clean texts count more
        weight = np.r_[np.full(len(seeds), 0.5 * len(words) / len(seeds)), often * (0.5 * len(words) / max(1e-9, often.sum()))]
        w, bias = squared_hinge(z, sign, weight)
        alpha = root @ w
        table = np.zeros(ALPHABET**3)
        for a, (n, v) in zip(alpha, sparse(marks), strict=True):
            np.add.at(table, n, a * v)
        machine = Machine(table.astype(np.float32), bias, empty.logistic)
        everything = sorted(set(in_bad) | set(in_good))
        scores = dict(zip(everything, machine.word_scores(everything).tolist(), strict=True))
        hard = sorted((w for w in in_good if w not in positive), key=lambda w: -scores[w] - 0.1 * np.log1p(in_good[w]))[:1500]
        negative = list(dict.fromkeys([*negative, *hard]))
        # words come in that look like the positive ones and speak for toxicity themselves
        positive |= {w for w in in_bad if scores[w] > 0.6 and proof[w] > 6 and clean(w)}
    # the last step also sees the toxic texts with their positive words in evasive spellings
    def evade(text: str) -> str:
        out = []
        for t in text.lower().split():
            bare = t.strip(EDGE) or t
            out.append(str(rng.choice(np.array(spellings(bare, rng), object))) if bare in positive and len(bare) > 2 else t)
        return " ".join(out)

    evasive = [evade(t) for t, v in zip(texts, y, strict=True) if v]
    machine.logistic = _logistic(machine.top([*texts, *evasive]), np.r_[y, np.ones(len(evasive))].astype(float))
    return machine


def training_rows(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_rows: int = 4000) -> list[tuple[str, int]]:
    """At most max_rows labelled texts, chosen by a hash of the id."""
    some = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("_i")).agg(F.max(label_col).cast("int").alias("_y"))
    some = some.orderBy(F.xxhash64("_i")).limit(max_rows)
    rows = docs.select(F.col(id_col).alias("_d"), F.col(text_col).cast("string").alias("_t")).join(F.broadcast(some), F.col("_d") == F.col("_i")).select("_t", "_y").limit(2 * max_rows).collect()
    return sorted((r[0] or "", r[1]) for r in rows)


def score(docs: DataFrame, machine: Machine, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """-> (doc_id, score)"""
    model = docs.sparkSession.sparkContext.broadcast((machine.table, machine.bias, machine.logistic))  # a table of fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = Machine(*model.value)
        for batch in batches:
            at = 0
            while at < len(batch):
                texts, size, start = [], 0, at
                while at < len(batch) and size < 4_000_000:
                    texts.append(batch.column(1)[at].as_py())
                    size += len(texts[-1] or "")
                    at += 1
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(start, at - start), pa.array(machine.scores(texts))], names=["doc_id", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")


def op1_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    held = F.pmod(crc_of_id("doc_id"), F.lit(3)) == 1
    machine = train(training_rows(docs, labels.where(~held)))
    return score(docs, machine).select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.7, 1).otherwise(0).alias("predicted"))
