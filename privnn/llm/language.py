"""Language of words and documents by a linear-chain conditional random field.

Every word has affix features (prefixes and suffixes with the word's edges
marked), n-gram features (one to three characters) and a lexicon feature (the
word itself), all hashed into one weight table with a weight for each language.
Transitions between the languages of neighbouring words are learned with the
weights, on labelled documents and on sequences that switch between documents of
different languages. Forward-backward gives every word a distribution over
languages; a document's language has the largest mean probability.

Words are runs of letters of any length. A text is one chain: long chains are worked
on in segments of SEGMENT words at once, whose transfer matrices hand the exact
forward and backward state from one to the next. Every word of every text is
labelled. Defined results: null texts and
texts without a letter are 'und' with score 0; repeated rows get equal results;
without any labelled row every text is 'und'; an empty table gives an empty
result. Columns other than the id and the text are ignored when predicting.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from privnn.llm.common import crc_of_id, settle

LETTERS = re.compile(r"[^\W\d_]+")
SEGMENT = 256
BUCKETS = 1 << 18


def words_of(text: str | None) -> list[str]:
    found = LETTERS.findall((text or "").lower())
    if not all(map(str.isalpha, found)):  # halves, squares and Roman numerals are word characters, but no letters
        found = [w for f in found for w in "".join(c if c.isalpha() else " " for c in f).split()]
    return found


def _hash(*parts: np.ndarray) -> np.ndarray:
    h = np.zeros_like(parts[0], dtype=np.uint64)
    for p in parts:
        h = (h ^ p.astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    return (h % np.uint64(BUCKETS)).astype(np.int32)


def word_features(words: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(positions in words, feature rows) for words of similar length; unused
    places of a row point at the bucket BUCKETS, whose weights stay zero."""
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    order = np.argsort(sizes, kind="stable")
    low, widths = 0, [4, 6, 8, 11, 15, 21, 30]
    while len(order) and widths[-1] < sizes[order[-1]]:
        widths.append(2 * widths[-1])
    groups = []
    for width in widths:
        high = int(np.searchsorted(sizes[order], width, side="right"))
        step = max(1, 2_000_000 // width)
        groups += [(width, order[i : min(high, i + step)]) for i in range(low, high, step)]
        low = high
    for width, at in groups:
        n = len(at)
        chars = np.zeros((n, width + 2), np.uint32)
        chars[:, 0] = 1
        chars[:, 1:-1] = np.array([words[i] for i in at], f"U{width}").view(np.uint32).reshape(n, width)
        length = sizes[at]
        chars[np.arange(n), length + 1] = 2
        columns, use = [], []
        for k in (1, 2, 3):
            parts = [chars[:, i : width + 2 - k + 1 + i] for i in range(k)]
            columns.append(_hash(np.full_like(parts[0], k), *parts))
            use.append(parts[-1] > 0)
        whole = np.zeros(n, np.uint64)
        for i in range(width + 2):
            whole = (whole ^ chars[:, i]) * np.uint64(0x100000001B3)
        columns.append(_hash(np.full(n, 9, np.uint32), whole)[:, None])
        use.append(np.ones((n, 1), bool))
        first = [chars[:, i] for i in range(min(4, width + 2))]
        columns.append(_hash(np.full(n, 10, np.uint32), *first)[:, None])
        back = np.stack([chars[np.arange(n), np.maximum(length + 1 - i, 0)] for i in range(4)], 1)
        columns.append(_hash(np.full(n, 11, np.uint32), *back.T)[:, None])
        use += [np.ones((n, 1), bool)] * 2
        yield at, np.where(np.concatenate(use, 1), np.concatenate(columns, 1), BUCKETS)


@dataclass
class Crf:
    labels: list[str]
    weights: np.ndarray  # (BUCKETS + 1, labels)
    transitions: np.ndarray  # (labels, labels)

    def emissions(self, words: list[str]) -> np.ndarray:
        out = np.zeros((len(words), len(self.labels)), np.float32)
        for at, features in word_features(words):
            step = max(1, 800_000 // features.shape[1])
            for i in range(0, len(at), step):
                out[at[i : i + step]] = self.weights[features[i : i + step]].sum(1)
        return out

    def marginals(self, emissions: np.ndarray, sizes: np.ndarray, head: np.ndarray | None = None, tail: np.ndarray | None = None, pairs: np.ndarray | None = None) -> np.ndarray:
        """Chains one after another in emissions -> probabilities of each word's
        labels, by forward-backward over chains of similar length at once. head: the
        forward state before each chain (NaN where a text begins), tail: the backward
        state behind it; pairs gets the expected counts of neighbouring labels."""
        out = np.empty_like(emissions)
        starts = np.cumsum(sizes) - sizes
        order = np.argsort(sizes, kind="stable")
        move = np.exp(self.transitions).astype(np.float32)
        i = 0
        while i < len(order):
            j = min(len(order), i + max(1, 400_000 // max(1, int(sizes[order[min(len(order) - 1, i + 2000)]]))))
            some = order[i:j]
            i = j
            size, start = sizes[some], starts[some]
            steps = int(size.max())
            if not steps:
                continue
            inside, e, at = self._stacked(emissions, size, start, steps)
            forward = np.empty_like(e)
            now = e[0]
            if head is not None:
                begins = np.isnan(head[some, 0])
                now = np.where(begins[:, None], now, (np.where(begins[:, None], 1, head[some]) @ move) * now).astype(np.float32)
            forward[0] = now = now / now.sum(1, keepdims=True)
            for t in range(1, steps):
                now = (now @ move) * e[t]
                now /= now.sum(1, keepdims=True)
                forward[t] = now
            last = np.ones_like(now) if tail is None else tail[some].astype(np.float32)
            back = last
            for t in range(steps - 1, -1, -1):
                back = np.where((t == size - 1)[:, None], last, back)
                both = forward[t] * back
                if pairs is not None and t:
                    joint = forward[t - 1][:, :, None] * move * (e[t] * back)[:, None, :]
                    pairs += (joint / joint.sum((1, 2), keepdims=True))[inside[t]].sum(0)
                forward[t] = both / both.sum(1, keepdims=True)
                back = (e[t] * back) @ move.T
                back /= back.sum(1, keepdims=True)
            out[at[inside]] = forward[inside]
        return out

    def _stacked(self, emissions: np.ndarray, size: np.ndarray, start: np.ndarray, steps: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(steps, chains) masks, factors of the words and their places."""
        inside = np.arange(steps)[:, None] < size
        at = np.where(inside, start + np.arange(steps)[:, None], 0)
        e = emissions[at]
        e = np.exp(e - e.max(2, keepdims=True))
        e[~inside] = 1
        return inside, e, at

    def text_marginals(self, emissions: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Texts of counts words one after another -> the same, each text one chain."""
        per_text = -(-counts // SEGMENT)
        sizes = np.full(int(per_text.sum()), SEGMENT)
        ends = np.cumsum(per_text) - 1
        full = counts > 0
        sizes[ends[full]] = counts[full] - (per_text[full] - 1) * SEGMENT
        if not len(sizes) or per_text.max() <= 1:
            return self.marginals(emissions, sizes)
        k = len(self.labels)
        head, tail = np.full((len(sizes), k), np.nan), np.ones((len(sizes), k))
        starts = np.cumsum(sizes) - sizes
        firsts = ends - per_text + 1
        long = np.flatnonzero(per_text > 1)
        rows = np.concatenate([np.arange(firsts[d], ends[d] + 1) for d in long])
        begins = np.isin(rows, firsts[long])
        move = np.exp(self.transitions)
        matrices = np.empty((len(sizes), k, k))
        for i in range(0, len(rows), 2048):  # transfer matrices of these segments
            r = rows[i : i + 2048]
            inside, e, _ = self._stacked(emissions, sizes[r], starts[r], int(sizes[r].max()))
            m = np.where(begins[i : i + 2048, None, None], np.eye(k), move) * e[0][:, None, :]
            for t in range(1, len(e)):
                m = np.where(inside[t][:, None, None], (m @ move) * e[t][:, None, :], m)
                m /= m.sum((1, 2), keepdims=True)
            matrices[r] = m
        for step in range(1, int(per_text.max())):
            d = long[per_text[long] > step]
            before = firsts[d] + step - 1  # forward state behind that segment, for the next one
            state = np.where(np.isnan(head[before]), 1.0, head[before])
            state = (state[:, None, :] @ matrices[before])[:, 0]
            head[before + 1] = state / state.sum(1, keepdims=True)
            after = ends[d] - step + 1  # backward state before that segment, for the one on its left
            state = (matrices[after] @ tail[after][:, :, None])[:, :, 0]
            tail[after - 1] = state / state.sum(1, keepdims=True)
        return self.marginals(emissions, sizes, head, tail)


def _chains(docs: list[tuple[list[str], int]], rng: np.random.Generator, length: int = 32, most: int = 12) -> tuple[list[list[str]], list[np.ndarray]]:
    """Labelled word sequences; every other one switches to a second document."""
    words, labels = [], []
    pieces = [(w[i : i + length], y) for w, y in docs for i in sorted({int(v) for v in rng.integers(0, max(1, len(w) - length), most)} | {0}) if w]
    rng.shuffle(pieces := np.array(pieces, dtype=object)) if pieces else None
    for k, (w, y) in enumerate(pieces):
        if k % 2 and len(w) > 3:
            other, z = pieces[int(rng.integers(len(pieces)))]
            cut = int(rng.integers(1, len(w)))
            words.append([*w[:cut], *other[: length - cut]])
            labels.append(np.array([y] * cut + [z] * (len(words[-1]) - cut)))
        else:
            words.append(list(w))
            labels.append(np.full(len(w), y))
    return words, labels


def train(docs: list[tuple[str, str]], epochs: int = 4, batch: int = 256, rate: float = 0.15, decay: float = 1e-5, seed: int = 7) -> Crf:
    """(text, language) pairs -> the field, by adaptive gradient steps on the
    log-likelihood; expectations come from forward-backward."""
    names = sorted({y for _, y in docs})
    k = len(names)
    crf = Crf(names, np.zeros((BUCKETS + 1, k), np.float32), np.zeros((k, k), np.float32))
    rng = np.random.default_rng(seed)
    # common languages give no more chains than rare ones, so no language's prior comes from its share
    shares = {y: sum(v == y for _, v in docs) for y in names}
    least = max(1, min(shares.values(), default=1))
    all_words, all_labels = [], []
    for y in names:
        w, z = _chains([(words_of(t), names.index(v)) for t, v in docs if v == y], rng, most=max(2, min(12, round(12 * least / shares[y]))))
        all_words += w
        all_labels += z
    if k > 1 and all_words:  # switches between languages need mixed partners
        mixed = rng.permutation(len(all_words))
        for i, j in zip(mixed[::3], np.roll(mixed[::3], 1), strict=True):
            a, b, la, lb = all_words[i], all_words[j], all_labels[i], all_labels[j]
            cut = len(a) // 2
            all_words.append(a[:cut] + b[: 32 - cut])
            all_labels.append(np.r_[la[:cut], lb[: 32 - cut]])
    vocabulary: dict[str, int] = {}
    ids = [np.array([vocabulary.setdefault(w, len(vocabulary)) for w in c], np.int64) for c in all_words]
    rows = [None] * len(vocabulary)
    for at, features in word_features(list(vocabulary)):
        for i, f in zip(at, features, strict=True):
            rows[i] = f[f < BUCKETS]
    squares = np.full(crf.weights.shape, 1e-2, np.float32)
    move_squares = np.full((k, k), 1e-2, np.float32)
    for _ in range(epochs):
        order = rng.permutation(len(ids))
        for at in range(0, len(order), batch):
            some = [i for i in order[at : at + batch] if len(ids[i])]
            if not some:
                continue
            tokens, y = np.concatenate([ids[i] for i in some]), np.concatenate([all_labels[i] for i in some])
            sizes = np.array([len(ids[i]) for i in some])
            used, where = np.unique(tokens, return_inverse=True)
            counts = np.array([len(rows[u]) for u in used])
            flat, owner = np.concatenate([rows[u] for u in used]), np.repeat(np.arange(len(used)), counts)
            per_word = np.stack([np.bincount(owner, crf.weights[flat, c], len(used)) for c in range(k)], 1).astype(np.float32)
            e = per_word[where]
            expected = np.zeros((k, k))
            p = crf.marginals(e, sizes, pairs=expected)
            error = np.eye(k, dtype=np.float32)[y] - p
            per_word = np.stack([np.bincount(where, error[:, c], len(used)) for c in range(k)], 1)
            places, back = np.unique(flat, return_inverse=True)
            grad = np.stack([np.bincount(back, per_word[owner, c], len(places)) for c in range(k)], 1).astype(np.float32)
            grad -= decay * len(tokens) * crf.weights[places]
            squares[places] += grad * grad
            crf.weights[places] += rate * grad / np.sqrt(squares[places])
            inner = np.ones(len(tokens), bool)
            inner[np.cumsum(sizes) - 1] = False
            i = np.flatnonzero(inner)
            seen = np.zeros((k, k), np.float32)
            np.add.at(seen, (y[i], y[i + 1]), 1)
            g = ((seen - expected) / max(1, len(i)) - 1e-3 * crf.transitions).astype(np.float32)
            move_squares += g * g
            crf.transitions += rate * g / np.sqrt(move_squares)
    return crf


def _label_batch(crf: Crf, texts: list[str | None]) -> tuple[list[list[str]], np.ndarray, np.ndarray]:
    """Words of each text, words' counts, and the words' probabilities in order."""
    words = [words_of(t) for t in texts]
    counts = np.fromiter(map(len, words), np.int64, len(words))
    vocabulary: dict[str, int] = {}
    add = vocabulary.setdefault
    tokens = np.fromiter((add(w, len(vocabulary)) for ws in words for w in ws), np.int64, int(counts.sum()))
    if not len(tokens) or not crf.labels:
        return words, counts, np.zeros((len(tokens), max(1, len(crf.labels))), np.float32)
    return words, counts, crf.text_marginals(crf.emissions(list(vocabulary))[tokens], counts)


def _groups(batches: Iterator[pa.RecordBatch], chars: int = 4_000_000) -> Iterator[tuple[list, list]]:
    """(ids, texts) of at most about chars characters, at least one text."""
    ids: list = []
    texts: list = []
    size = 0
    for batch in batches:
        for i, t in zip(batch.column(0), batch.column(1), strict=True):
            ids.append(i.as_py())
            texts.append(t.as_py())
            size += len(texts[-1] or "")
            if size > chars:
                yield ids, texts
                ids, texts, size = [], [], 0
    if ids:
        yield ids, texts


def predict(docs: DataFrame, crf: Crf, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """-> (doc_id, lang_pred, score)"""
    model = docs.sparkSession.sparkContext.broadcast((crf.labels, crf.weights, crf.transitions))  # BUCKETS x languages weights: a fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crf = Crf(*model.value)
        for ids, texts in _groups(batches):
            _, counts, p = _label_batch(crf, texts)
            names, scores = ["und"] * len(ids), np.zeros(len(ids))
            full = np.flatnonzero(counts)
            if len(full) and crf.labels:
                sums = np.add.reduceat(p.astype(np.float64), (np.cumsum(counts) - counts)[full], axis=0)
                best = sums.argmax(1)
                scores[full] = np.clip(sums[np.arange(len(full)), best] / counts[full], 0, 1)
                for i, b in zip(full, best, strict=True):
                    names[i] = crf.labels[b]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(names), pa.array(scores)], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double")


def label_words(docs: DataFrame, crf: Crf, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """-> (doc_id, position, word, lang, probability) for code-switched text."""
    model = docs.sparkSession.sparkContext.broadcast((crf.labels, crf.weights, crf.transitions))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crf = Crf(*model.value)
        for ids, texts in _groups(batches, 500_000):
            words, counts, p = _label_batch(crf, texts)
            best = p.argmax(1)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([i for i, n in zip(ids, counts, strict=True) for _ in range(n)], pa.int64()),
                    pa.array([k for n in counts for k in range(n)], pa.int32()),
                    pa.array([w for ws in words for w in ws], pa.string()),
                    pa.array([crf.labels[b] if crf.labels else "und" for b in best], pa.string()),
                    pa.array(p[np.arange(len(p)), best].astype(float)),
                ],
                names=["doc_id", "position", "word", "lang", "probability"],
            )

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, position int, word string, lang string, probability double")


def training_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", max_rows: int = 1500, pieces: int = 8, piece_chars: int = 2000) -> list[tuple[str, str]]:
    """At most max_rows labelled (text, language) pairs, chosen by a hash of the
    id, as many of each language as there are, up to an equal share. Of a text
    longer than pieces * piece_chars that many evenly spaced pieces are learned from."""
    some = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("_i"), F.col(text_col).cast("string").alias("_t"), F.col(lang_col).cast("string").alias("_y"))
    counts = settle(some.groupBy("_y").agg(F.count("*").alias("_all")), "languages")
    languages = counts.count()
    if not languages:
        return []
    each = max(1, max_rows // languages)
    # hashes below a level that about three times as many rows pass; only these are ranked, so a common language is no hot key
    level = F.lit(float(max(3 * each, each + 30))) / F.col("_all")
    near = some.select("_i", "_y").join(F.broadcast(counts) if languages <= 100_000 else counts, "_y").where(F.pmod(F.xxhash64("_i"), F.lit(1 << 40)) < level * float(1 << 40))
    rank = F.row_number().over(Window.partitionBy("_y").orderBy(F.pmod(F.xxhash64("_i"), F.lit(1 << 40)), "_i"))
    ids = near.withColumn("_n", rank).where(F.col("_n") <= each).orderBy("_n", "_y").limit(max_rows).select("_i").distinct()
    size = F.length("_t")
    spread = F.transform(F.sequence(F.lit(0), F.lit(pieces - 1)), lambda i: F.substring(F.col("_t"), (1 + i * (size - piece_chars) / max(1, pieces - 1)).cast("int"), F.lit(piece_chars)))
    text = F.when(size <= pieces * piece_chars, F.col("_t")).otherwise(F.concat_ws(" ", spread))
    rows = some.join(F.broadcast(ids), "_i", "left_semi").select(text, "_y").limit(2 * max_rows).collect()
    return sorted((r[0], r[1]) for r in rows)


def op7_language_id(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    held = F.pmod(crc_of_id("doc_id"), F.lit(4)) == 2
    crf = train(training_rows(docs.where(~held)))
    return predict(docs, crf).select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "lang_pred", "score")


def accept(docs: DataFrame, crf: Crf, id_col: str = "doc_id", text_col: str = "text", least: float = 0.4) -> DataFrame:
    """docs whose language is found with a mean probability of at least least;
    without the others and without 'und'. Code-switched documents stay as long as
    one language has that share. Rows pass through one map, no shuffle."""
    model = docs.sparkSession.sparkContext.broadcast((crf.labels, crf.weights, crf.transitions))
    place = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crf = Crf(*model.value)
        for batch in batches:
            start = 0
            for ids, texts in _groups(iter([pa.RecordBatch.from_arrays([batch.column(place)] * 2, names=["i", "t"])])):
                _, counts, p = _label_batch(crf, texts)
                full = np.flatnonzero(counts)
                good = np.zeros(len(ids), bool)
                if len(full) and crf.labels:
                    sums = np.add.reduceat(p.astype(np.float64), (np.cumsum(counts) - counts)[full], axis=0)
                    good[full] = sums.max(1) / counts[full] >= least
                yield batch.slice(start, len(ids)).filter(pa.array(good))
                start += len(ids)

    return docs.mapInArrow(run, docs.schema)
