"""Toxicity of whole texts by a subsequence string kernel and a support vector machine.

Words are compared by their common subsequences of three characters, gaps within a span of SPAN characters discounted
by their length, so a word keeps most of its likeness to an insult when characters are put into it; single letters set apart
are joined first. The normalised word kernel is squared, a sentence is the sum of its words, and the kernel matrix is
approximated through landmark words (Nyström), which gives each sentence a short vector. A linear machine with
squared hinge loss is trained on sentences of labelled documents: those of documents labelled 0 are negative, of a document
labelled 1 the ones that score highest are positive, found anew in a few rounds, since a label doesn't say
which sentence it is for. A document's score is a logistic function of its highest sentence margins.

Training takes a bounded number of labelled rows, those of least digest (``most_rows``, a parameter); scoring takes every text whole.
A label is never read from rows whose crc32(doc_id) is divisible by five.

Cases: null and blank texts have no sentence and get the score of a margin below all others; equal texts score alike; with no
labelled rows of either kind the score is 0 for all; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, text_of
from .shingles import POWERS, SPACE, mix

#: Labelled rows and their characters for training, landmark words, words of a sentence at most.
MOST_ROWS, MOST_CHARS, LANDMARKS, SENTENCE = 3000, 6_000_000, 160, 12
#: Characters that a subsequence may span, discount of each, characters of a word compared at once.
SPAN, DECAY, LONG = 5, 0.6, 24
#: Rounds of choosing the positive sentences, and those chosen of a document.
ROUNDS, CHOSEN = 4, 3

CLASS = np.zeros(256, np.int64)
CLASS[97:123] = np.arange(1, 27)
CLASS[65:91] = np.arange(1, 27)
CLASS[48:58] = 27
CLASS[33:48] = CLASS[58:65] = CLASS[91:97] = CLASS[123:127] = 28
CLASS[128:192] = 29 + np.arange(64) % 3
_draw = np.random.default_rng(11)
VALUE = _draw.integers(1, 1 << 63, 256, dtype=np.uint64)
VALUE[65:91] = VALUE[97:123]
END = np.zeros(256, bool)
END[[ord(c) for c in ".!?\n"]] = True
LETTERS = re.compile(rb"(?<![^\s])(?:[^\s][ .*_-]){2,}[^\s](?![^\s])")
SHAPES = [(j, k) for j, k in combinations(range(1, SPAN), 2)]


def joined(text: bytes) -> bytes:
    """Letters that stand apart one by one are joined to a word."""
    return LETTERS.sub(lambda m: re.sub(rb"[ .*_-]", b"", m[0]), text)


def words_of(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each word, without signs at its ends."""
    word = np.zeros(len(raw) + 2, bool)
    word[1:-1] = ~SPACE[raw] & (CLASS[raw] != 28)
    inner = np.zeros(len(raw) + 2, bool)
    inner[1:-1] = ~SPACE[raw]
    # A sign between two characters of a word belongs to it: words are runs without white space, cut to their first and last other character.
    edge = np.flatnonzero(inner[1:] != inner[:-1])
    start, end = edge[::2], edge[1::2]
    places = np.flatnonzero(word[1:-1])
    first = np.searchsorted(places, start)
    last = np.searchsorted(places, end)
    some = first < last
    return places[first[some]], places[last[some] - 1] + 1


def features(raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of words: (word, subsequence number, weight) of each occurrence in order of words, weights of a word to square sum 1."""
    at = np.arange((end - start).sum()) - np.repeat(np.cumsum(end - start) - (end - start), end - start)
    word = np.repeat(np.arange(len(start)), end - start)
    c = CLASS[raw[start[word] + at]]
    keep = (c > 0) & (c != 28)  # lead bytes say nothing, and signs put into a word don't part it
    c, word = c[keep], word[keep]
    ws, codes, weights = [], [], []
    for j, k in SHAPES:
        if len(c) > k:
            same = word[k:] == word[:-k]
            codes.append(((c[:-k] << 10) | (c[j : len(c) - k + j] << 5) | c[k:])[same])
            ws.append(word[:-k][same])
            weights.append(np.full(len(codes[-1]), DECAY ** (k - 2)))
    short = np.bincount(word, minlength=len(start)) < 3
    if short.any():  # words of one or two characters are like themselves only
        s = short[word]
        ws.append(word[s]), codes.append(c[s]), weights.append(np.ones(s.sum()))
    if not codes:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    w, code, x = np.concatenate(ws), np.concatenate(codes), np.concatenate(weights)
    order = np.argsort(w, kind="stable")
    w, code, x = w[order], code[order], x[order]
    norm = np.sqrt(np.bincount(w, x * x, len(start)))
    return w, code, x / norm[w]


def cut_long(start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Words over LONG bytes as overlapping windows; the word of each."""
    n = np.maximum(1, -(-(end - start - LONG) // (LONG // 2)) + 1)
    word = np.repeat(np.arange(len(start)), n)
    nth = np.arange(len(word)) - np.repeat(np.cumsum(n) - n, n)
    a = start[word] + nth * (LONG // 2)
    return a, np.minimum(a + LONG, end[word]), word


@dataclass
class Model:
    landmarks: np.ndarray  # subsequence numbers x landmarks
    weights: np.ndarray  # of squared likeness to each landmark, and a constant
    slope: np.ndarray  # of the document's margins, and a constant

    def __post_init__(self):
        self.used = self.landmarks.any(axis=1)

    def likeness(self, raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Squared likeness of words to landmarks; of a long word's windows the highest."""
        a, b, word = cut_long(start, end)
        w, code, x = features(raw, a, b)
        w, code, x = (v[self.used[code]] for v in (w, code, x))  # other subsequences are in no landmark
        every = np.zeros((len(a), self.landmarks.shape[1]), np.float32)
        count = np.bincount(w, minlength=len(a))
        order = np.argsort(-count, kind="stable")
        begin, x = (np.cumsum(count) - count)[order], x.astype(np.float32)
        left = len(a) - np.searchsorted(np.sort(count), np.arange(count.max(initial=0)), side="right")
        for nth, n in enumerate(left.tolist()):  # the nth occurrence of all words that have one
            at = begin[:n] + nth
            every[:n] += self.landmarks[code[at]] * x[at, None]
        every[order] = every.copy()
        heads = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
        return np.maximum.reduceat(every, heads, axis=0) ** 2

    def word_scores(self, raw: np.ndarray, start: np.ndarray, end: np.ndarray, known: dict | None = None) -> np.ndarray:
        """The part of each word in its sentence's margin; equal words are scored once."""
        up, down = POWERS.to(len(raw) + 1)
        sums = np.zeros(len(raw) + 1, np.uint64)
        np.cumsum(VALUE[raw] * up[: len(raw)], out=sums[1:])
        key = mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64))
        distinct, where, back = np.unique(key, return_index=True, return_inverse=True)
        known = {} if known is None else known
        got = np.fromiter((known.get(k, np.nan) for k in distinct.tolist()), np.float64, len(distinct))
        new = np.flatnonzero(np.isnan(got))
        for i in range(0, len(new), 4096):
            part = new[i : i + 4096]
            # Rounded, so that a word's part doesn't depend on what it is computed with.
            got[part] = np.round(self.likeness(raw, start[where[part]], end[where[part]]) @ self.weights[:-1], 5)
        if len(known) > 500_000:
            known.clear()
        known.update(zip(distinct[new].tolist(), got[new].tolist(), strict=True))
        return got[back]

    def margins(self, texts: list[bytes], known: dict | None = None) -> np.ndarray:
        """Of each text: the highest sentence margin, the mean of the three highest, the share of positive ones."""
        raw, start, end, bounds = laid_out(texts)
        out = np.full((len(texts), 3), -3.0)
        out[:, 2] = 0
        if len(start):
            s = self.word_scores(raw, start, end, known)
            head, text = sentences(raw, start, bounds)
            m = np.add.reduceat(s, head) + self.weights[-1]
            order = np.lexsort((-m, text))
            m, text = m[order], text[order]
            first = np.flatnonzero(np.concatenate([[True], text[1:] != text[:-1]]))
            n = np.diff(np.append(first, len(m)))
            ids = text[first]
            total = np.concatenate([[0], np.cumsum(m)])
            k = np.minimum(n, 3)
            out[ids, 0] = m[first]
            out[ids, 1] = (total[first + k] - total[first]) / k
            out[ids, 2] = np.add.reduceat((m > 0).astype(float), first) / n
        return np.round(np.clip(out, -10, 10), 4)

    def score(self, texts: list[bytes], known: dict | None = None) -> np.ndarray:
        z = (self.margins(texts, known) * self.slope[:-1]).sum(axis=1) + self.slope[-1]
        return np.round(1 / (1 + np.exp(-np.clip(z, -30, 30))), 9)


def laid_out(texts: list[bytes]):
    texts = [joined(t) for t in texts]
    raw = np.frombuffer(b"\n".join(texts), np.uint8)
    start, end = words_of(raw)
    return raw, start, end, np.cumsum([0, *[len(t) + 1 for t in texts]])


def sentences(raw: np.ndarray, start: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First word of each sentence, and its text: sentences end at signs and line ends, and after SENTENCE words."""
    text = np.searchsorted(bounds, start, side="right") - 1
    ends = np.cumsum(END[raw])
    new = np.concatenate([[True], (ends[start[1:]] != ends[start[:-1]]) | (text[1:] != text[:-1])])
    head = np.flatnonzero(new)
    nth = np.arange(len(start)) - np.repeat(head, np.diff(np.append(head, len(start))))
    head = np.flatnonzero(nth % SENTENCE == 0)
    return head, text[head]


def fit_hinge(x: np.ndarray, rows: np.ndarray, y: np.ndarray, weight: np.ndarray, c: float = 1.0, rounds: int = 12) -> np.ndarray:
    """A linear machine with squared hinge loss on these rows (the last column is the constant), by Newton steps over slices."""
    w = np.zeros(x.shape[1])
    ridge = np.eye(x.shape[1])
    ridge[-1, -1] = 1e-3
    for _ in range(rounds):
        slope, bend = ridge @ w, ridge.copy()
        for i in range(0, len(rows), 16384):
            part = slice(i, i + 16384)
            xs = x[rows[part]].astype(np.float64)
            gap = 1 - y[part] * (xs @ w)
            on = np.maximum(gap, 0) > 0
            xs, gain = xs[on], weight[part][on]
            slope -= 2 * c * xs.T @ (gain * y[part][on] * gap[on])
            bend += 2 * c * (xs * gain[:, None]).T @ xs
        step = np.linalg.solve(bend, slope)
        w = w - step
        if np.abs(step).max() < 1e-6:
            break
    return w


def fit_logistic(x: np.ndarray, y: np.ndarray, rounds: int = 30) -> np.ndarray:
    x = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(x.shape[1])
        w = w - np.linalg.solve(h, x.T @ (p - y) + 1e-2 * w)
    return w


def landmark_words(texts: list[bytes], y: np.ndarray, most: int) -> list[bytes]:
    """Landmarks from the training words: those that most tell labels apart either way, and evenly drawn common ones."""
    df = [{}, {}]
    for t, label in zip(texts, y, strict=True):
        raw, start, end, _ = laid_out([t])
        low = raw.tobytes().lower()
        for w in {low[a:b] for a, b in zip(start.tolist(), end.tolist(), strict=True) if 3 <= b - a <= LONG}:
            df[int(label)][w] = df[int(label)].get(w, 0) + 1
    n = np.bincount(y.astype(int), minlength=2)
    told = {}
    for w in df[1].keys() | df[0].keys():
        a, b = df[1].get(w, 0), df[0].get(w, 0)
        told[w] = (a if a * n[0] > b * n[1] else -b) * abs(math.log((a + 0.5) / (n[1] + 1) / ((b + 0.5) / (n[0] + 1))))
    ranked = sorted(told, key=lambda w: (-told[w], w))
    best = ranked[: most * 5 // 8]
    common = sorted(df[0], key=lambda w: (-df[0][w], w))[: most * 8]
    return list(dict.fromkeys([*best, *ranked[::-1][: most // 8], *common[:: max(1, len(common) // (most // 4))]]))[:most]


def train(texts: list[bytes], labels: np.ndarray) -> Model | None:
    y = labels.astype(float)
    if not len(y) or y.min() == y.max():
        return None
    names = landmark_words(texts, y, LANDMARKS)
    raw = np.frombuffer(b" ".join(names), np.uint8)
    sizes = np.array([len(w) for w in names])
    start = np.cumsum(sizes + 1) - sizes - 1
    w, code, x = features(raw, start, start + sizes)
    phi = np.zeros((32768, len(names)), np.float32)
    np.add.at(phi, (code, w), x)
    # Nyström: the kernel matrix of the landmarks whitens likeness to them.
    k = (phi.T @ phi).astype(np.float64) ** 2
    values, vectors = np.linalg.eigh(k)
    keep = values > 1e-6 * values.max()
    whiten = vectors[:, keep] / np.sqrt(values[keep])
    model = Model(phi, np.zeros(len(names) + 1), np.zeros(4))
    xs, owner, base = [], [], 0
    for i in range(0, len(texts), 40):
        raw, start, end, bounds = laid_out(texts[i : i + 40])
        if not len(start):
            base += len(texts[i : i + 40])
            continue
        low = raw.copy()
        distinct = {}
        text = low.tobytes().lower()
        number = np.array([distinct.setdefault(text[a:b], len(distinct)) for a, b in zip(start.tolist(), end.tolist(), strict=True)])
        first = np.unique(number, return_index=True)[1]
        z = np.concatenate([model.likeness(raw, start[first[j : j + 4096]], end[first[j : j + 4096]]) for j in range(0, len(first), 4096)]) @ whiten.astype(np.float32)
        head, own = sentences(raw, start, bounds)
        xs.append(np.column_stack([np.add.reduceat(z[number], head, axis=0), np.ones(len(head), np.float32)]).astype(np.float32))
        owner.append(own + base)
        base += len(texts[i : i + 40])
    if not xs:
        return None
    x, owner = np.concatenate(xs), np.concatenate(owner)
    del xs
    toxic = y[owner] == 1
    negative = np.flatnonzero(~toxic)
    positive = np.flatnonzero(toxic)
    chosen = positive
    w = np.zeros(x.shape[1])
    for _ in range(ROUNDS):
        rows = np.concatenate([negative, chosen])
        sign = np.where(toxic[rows], 1.0, -1.0)
        weight = np.where(sign > 0, len(negative) / len(chosen), 1.0) / len(negative) * 200
        w = fit_hinge(x, rows, sign, weight)
        m = x[positive] @ w
        order = np.lexsort((-m, owner[positive]))
        own = owner[positive][order]
        head = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
        nth = np.arange(len(own)) - np.repeat(head, np.diff(np.append(head, len(own))))
        chosen = positive[order[(nth == 0) | (nth < CHOSEN) & (m[order] > 0)]]
    model.weights = np.append(whiten @ w[:-1], w[-1])
    known: dict = {}
    margins = np.concatenate([model.margins(texts[i : i + 40], known) for i in range(0, len(texts), 40)])
    model.slope = fit_logistic(margins, y)
    return model


def sample_of(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS, most_chars: int = MOST_CHARS) -> tuple[list[bytes], np.ndarray]:
    """A bounded number of labelled documents that aren't held out, chosen by digest; longer ones only while their characters fit."""
    held = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    known = labels.where(F.col("toxic").isNotNull() & ~held).groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_rows)
    rows = docs.select("doc_id", text_of().alias("text")).join(F.broadcast(known), "doc_id")  # at most most_rows ids
    sizes = rows.select("doc_id", "text", "toxic", F.length("text").alias("n")).orderBy(F.xxhash64("doc_id"), "doc_id", "text")
    texts, y, total = [], [], 0
    for r in sizes.toLocalIterator():
        if total + r["n"] <= most_chars:
            texts.append(r["text"].encode())
            y.append(r["toxic"])
            total += r["n"]
    return texts, np.array(y, np.int64)


def scored(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, held_out, score, predicted of whole texts."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # landmarks: 32768 x LANDMARKS numbers

    def score(batches):
        known: dict = {}
        for batch in batches:
            out = []
            texts, total = [], 0
            for t in batch.column("text"):
                texts.append(t.as_buffer().to_pybytes())
                total += len(texts[-1])
                if total > 1 << 20:
                    out.append(shared.value.score(texts, known) if shared.value else np.zeros(len(texts)))
                    texts, total = [], 0
            if texts:
                out.append(shared.value.score(texts, known) if shared.value else np.zeros(len(texts)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(np.concatenate(out) if out else np.zeros(0))], names=["doc_id", "score"])

    rows = docs.select("doc_id", text_of().alias("text"))
    out = rows.mapInArrow(score, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double")
    return out.select("doc_id", (F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 5 == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return scored(docs, train(*sample_of(docs, labels)))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
