"""A quality classifier: histogram gradient-boosted trees over statistics of a document's text.

Statistics come from the text alone.  Training rows are labelled documents outside the held-out third; at most
``SAMPLE_ROWS`` of them are used, those whose hashed ids come first, so the fit costs the same at any size of the corpus.
The trees are complete binary trees kept in flat arrays (feature, threshold, leaf value), so scoring walks all rows of a
batch down a tree one level at a time with numpy.

Edge cases: a null or empty text has all statistics zero and is scored; without usable labels, or with one class only,
the score is the share of label 1 (0.5 without any label); repeated label rows count once, the highest label winning; of
rows that repeat a doc_id one is learned from, chosen by its text, and all are scored; a null doc_id is not held out.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from urank.llm.common import fields, map_rows, pick, remainder_of_id, utf8

SAMPLE_ROWS = 20_000
BINS, TREES, DEPTH, RATE, L2, MIN_ROWS = 64, 80, 4, 0.15, 1.0, 20
#: Words that are held as separate objects at once come from so many bytes of text.
PIECE_BYTES = 4 << 20

_CLASS = np.zeros(256, dtype=np.int64)
for _at, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" ", b"\n", b".,", b"!", b"?", b"|", b"#*$%&<>", b":;'\"()-")):
    _CLASS[list(_chars)] = _at + 1
_CLASS[128:] = 12
_N_CLASSES = 13
#: Frequent words of four languages.
_STOP = frozenset("the of and to in is that for it as was with be by on der die und den von zu das mit la le et les des en un que est el los se del por".split())
FEATURES = [f"class_{k}" for k in range(_N_CLASSES)] + ["log_bytes", "log_words", "word_length", "long_words", "distinct_words", "distinct_rate", "distinct_pairs", "same_next", "stop_words", "capital_words", "upper_words", "log_lines", "words_a_line", "same_lines", "short_lines"]


def statistics(text: str | None) -> np.ndarray:
    """The features of one text, in the order of FEATURES."""
    data = utf8(text)
    x = np.zeros(len(FEATURES))
    if not data:
        return x
    counts = np.bincount(np.frombuffer(data, dtype=np.uint8), minlength=256)
    x[:_N_CLASSES] = np.bincount(_CLASS, weights=counts, minlength=_N_CLASSES) / len(data)
    n = long = same = stop = capital = upper = letters = 0
    seen, pairs, last, at = set(), set(), None, 0
    while at < len(text):
        end = len(text)
        if end - at > PIECE_BYTES:
            end = next((k for k in range(at + PIECE_BYTES, len(text)) if text[k].isspace()), len(text))
        words = text[at:end].split()
        at = end
        n += len(words)
        seen.update(map(hash, words) if len(text) > PIECE_BYTES else words)
        following = list(zip(words, words[1:], strict=False))
        pairs.update(map(hash, following))
        same += sum(a == b for a, b in following) + (last is not None and bool(words) and words[0] == last)
        last = words[-1] if words else last
        stop += sum(map(_STOP.__contains__, words))
        capital += sum(map(str.istitle, words))
        upper += sum(map(str.isupper, words))
        sizes = list(map(len, words))
        letters += sum(sizes)
        long += sum(s > 12 for s in sizes)
    lines = [h for h in text.split("\n") if h and not h.isspace()]
    m = max(n, 1)
    x[_N_CLASSES:] = (
        math.log1p(len(data)), math.log1p(n), letters / m, long / m, len(seen) / m, len(seen) / math.sqrt(m), len(pairs) / max(n - 1, 1), same / m, stop / m, capital / m, upper / m,
        math.log1p(len(lines)), n / max(len(lines), 1), 1 - len(set(lines)) / max(len(lines), 1), sum(len(h) < 20 for h in lines) / max(len(lines), 1),
    )
    return x


@dataclass
class Forest:
    """Complete trees: node k has children 2k+1 and 2k+2; a row goes right if its value is over the threshold."""

    base: float
    feature: np.ndarray  # trees x inner nodes
    threshold: np.ndarray
    leaf: np.ndarray  # trees x leaves

    def score(self, x: np.ndarray) -> np.ndarray:
        """Probability of label 1 for each row."""
        total, rows = np.full(len(x), self.base), np.arange(len(x))
        inner = self.feature.shape[1] if len(self.feature) else 0
        for f, t, v in zip(self.feature, self.threshold, self.leaf, strict=True):
            node = np.zeros(len(x), dtype=np.int64)
            while inner and node.min(initial=inner) < inner:
                node = 2 * node + 1 + (x[rows, f[node]] > t[node])
            total += v[node - inner]
        return 1 / (1 + np.exp(-total))


def fit(x: np.ndarray, y: np.ndarray) -> Forest:
    """Boost trees on the logistic loss, with histograms of gradients over quantile bins."""
    share = float(y.mean()) if len(y) else 0.5
    base = math.log(max(share, 1e-6) / max(1 - share, 1e-6))
    inner, leaves = (1 << DEPTH) - 1, 1 << DEPTH
    if not len(y) or share in (0.0, 1.0):
        return Forest(base, np.zeros((0, inner), int), np.zeros((0, inner)), np.zeros((0, leaves)))
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, BINS + 1)[1:-1])) for c in x.T]
    binned = np.stack([np.searchsorted(e, c, side="left") for e, c in zip(edges, x.T, strict=True)])
    score, made = np.full(len(y), base), ([], [], [])
    for _ in range(TREES):
        p = 1 / (1 + np.exp(-score))
        g, h = y - p, p * (1 - p)
        feature, cut, threshold = np.zeros(inner, int), np.full(inner, BINS), np.full(inner, np.inf)
        node = np.zeros(len(y), dtype=np.int64)
        for level in range(DEPTH):
            first, width = (1 << level) - 1, 1 << level
            key = (node - first) * BINS
            best = np.full(width, 1e-6)
            for k, b in enumerate(binned):
                at = key + b
                hist = [np.bincount(at, weights=w, minlength=width * BINS).reshape(width, BINS).cumsum(axis=1) for w in (g, h, None)]
                (gl, hl, nl), (ga, ha, na) = hist, (z[:, -1:] for z in hist)
                gain = gl**2 / (hl + L2) + (ga - gl) ** 2 / (ha - hl + L2) - ga**2 / (ha + L2)
                gain[(nl < MIN_ROWS) | (na - nl < MIN_ROWS)] = 0
                at_bin = gain[:, :-1].argmax(axis=1)
                top = gain[np.arange(width), at_bin]
                for j in np.flatnonzero((top > best) & (at_bin < len(edges[k]))):
                    best[j] = top[j]
                    feature[first + j], cut[first + j], threshold[first + j] = k, at_bin[j], edges[k][at_bin[j]]
            node = 2 * node + 1 + (binned[feature[node], np.arange(len(y))] > cut[node])
        at = node - inner
        value = RATE * np.bincount(at, weights=g, minlength=leaves) / (np.bincount(at, weights=h, minlength=leaves) + L2)
        score += value[at]
        for store, part in zip(made, (feature, threshold, value), strict=True):
            store.append(part)
    return Forest(base, *map(np.stack, made))


def held_out(column: str = "doc_id") -> Column:
    """Whether an id belongs to the third that is never learned from."""
    return F.coalesce(remainder_of_id(column, 3) == 1, F.lit(False))


def train(documents: DataFrame, labels: DataFrame, target: str = "quality", sample_rows: int = SAMPLE_ROWS) -> Forest:
    """Fit on a bounded sample of labelled documents outside the held-out third."""
    known = pick(labels, "doc_id", target).where(F.col(target).isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out())
    known = known.groupBy("doc_id").agg(F.max(target).alias("label")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    rows = pick(documents, "doc_id", "text").join(F.broadcast(known), "doc_id")  # sample_rows ids at most, each with any number of rows
    rows = rows.groupBy("doc_id").agg(F.min_by("text", F.xxhash64("text")).alias("text"), F.max("label").alias("label"))  # one row for an id

    def make():
        return lambda ids, texts, ys: [(i, float(y), statistics(t).tobytes()) for i, t, y in zip(ids, texts, ys, strict=True)]

    got = map_rows(rows.select("doc_id", "text", "label"), fields(doc_id="long", y="double", x="binary"), make).collect()
    got.sort(key=lambda r: (r["doc_id"], bytes(r["x"])))
    x = np.array([np.frombuffer(r["x"]) for r in got]).reshape(-1, len(FEATURES))
    return fit(x, np.array([r["y"] for r in got]))


def classify(documents: DataFrame, labels: DataFrame, target: str = "quality") -> DataFrame:
    """Per document: doc_id, held_out, score, predicted."""
    model = documents.sparkSession.sparkContext.broadcast(train(documents, labels, target))

    def make():
        def step(ids, texts, outs):
            p = model.value.score(np.array([statistics(t) for t in texts]).reshape(-1, len(FEATURES)))
            return list(zip(ids, outs, p.tolist(), (p >= 0.5).astype(int).tolist(), strict=True))

        return step

    rows = pick(documents, "doc_id", "text").withColumn("out", held_out())
    return map_rows(rows, fields(doc_id="long", held_out="boolean", score="double", predicted="int"), make)
