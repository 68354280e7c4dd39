"""Quality scores: histogram gradient-boosted trees over document statistics.

Statistics of the text alone (byte classes, words, lines, repetition) are binned by
quantiles; trees grow leaf by leaf on the logistic loss from gradient histograms.
The fitted trees are flattened into four arrays (feature, threshold, left child,
value) that a whole batch descends together in numpy.

Fitting takes a bounded sample of labelled rows (`max_rows`, by hash of the id);
scoring reads every whole text.  Null text counts as empty and gets the score of an
empty document.  Without any labelled row the score is the constant 0.5.  Repeated rows
are scored each, rows with a null id too; a labelled id that repeats is fitted on once,
with its least text.  An empty table gives an empty one.  Other columns, whatever their
names, are ignored by scores and passed on by `keep_good`.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, whole_text

#: Most labelled rows that a model is fitted on.
MAX_TRAINING_ROWS = 20_000
CLASSES = {
    "lower": b"abcdefghijklmnopqrstuvwxyz",
    "upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "digit": b"0123456789",
    "stop": b".?!",
    "comma": b",;:",
    "mark": b"#$%&*@^~=+<>\\`",
    "bar": b"|",
    "bang": b"!",
    "bracket": b"()[]{}/_-\"'",
    "newline": b"\n",
    "space": b" \t\r\x0b\x0c",
}
NAMES = (
    *CLASSES, "high_byte", "log_bytes", "log_words", "word_length", "distinct_words", "top_word", "repeats_last",
    "capital_words", "odd_endings", "lines", "line_words", "repeated_lines", "short_words", "long_words", "byte_entropy",
)
_CLASS_OF = [np.frombuffer(v, np.uint8) for v in CLASSES.values()]


def statistics(text: str) -> list[float]:
    """The statistics named in NAMES, all of the whole text."""
    data = text.encode("utf-8", "replace")
    n = len(data)
    counts = np.bincount(np.frombuffer(data, np.uint8), minlength=256) if n else np.zeros(256, np.int64)
    share = counts / max(1, n)
    out = [float(share[c].sum()) for c in _CLASS_OF]
    words = text.split()
    w = len(words)
    tally = Counter(words)
    sizes = np.fromiter(map(len, words), np.int64, w)
    lines = text.split("\n")
    shown = share[share > 0]
    out += [
        float(share[128:].sum()),
        float(np.log1p(n)),
        float(np.log1p(w)),
        float(sizes.mean()) if w else 0.0,
        len(tally) / max(1, w),
        max(tally.values()) / w if w else 0.0,
        sum(map(str.__eq__, words, words[1:])) / max(1, w),
        sum(map(str.isupper, words)) / max(1, w),
        sum(not x[-1].isalnum() and x[-1] not in ".,?!;:" for x in words) / max(1, w),
        float(np.log1p(len(lines))),
        w / len(lines),
        1 - len(set(lines)) / len(lines),
        float((sizes <= 3).mean()) if w else 0.0,
        float((sizes >= 12).mean()) if w else 0.0,
        float(-(shown * np.log2(shown)).sum()) if n else 0.0,
    ]
    return out


@dataclass
class Trees:
    """All trees in one set of arrays; a negative left child marks a leaf."""

    base: float
    roots: np.ndarray
    feature: np.ndarray
    threshold: np.ndarray
    left: np.ndarray
    value: np.ndarray

    def raw(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for root in self.roots:
            at = np.full(len(x), root)
            while True:
                child = self.left[at]
                inner = child >= 0
                if not inner.any():
                    break
                right = x[rows, self.feature[at]] > self.threshold[at]
                at = np.where(inner, child + right, at)
            total += self.value[at]
        return total

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.raw(x), -40, 40)))


def fit_trees(
    x: np.ndarray, y: np.ndarray, rounds: int = 80, leaves: int = 12, rate: float = 0.12, bins: int = 64,
    least_rows: int = 8, l2: float = 1.0, seed_rows: int = 0,
) -> Trees:
    """Boost `rounds` trees on the logistic loss; splits are bin edges."""
    if not len(y) or y.min() == y.max():
        p = (y.sum() + 0.5) / (len(y) + 1)
        none = np.array([0])
        return Trees(float(np.log(p / (1 - p))), none, none, np.zeros(1), np.array([-1]), np.zeros(1))
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
    binned = np.stack([np.searchsorted(e, c, side="left") for e, c in zip(edges, x.T, strict=True)], axis=1).astype(np.int64)
    d = x.shape[1]
    offset = np.arange(d) * bins
    p = y.mean()
    base = float(np.log(p / (1 - p)))
    raw = np.full(len(y), base)
    arrays: dict[str, list] = {"feature": [], "threshold": [], "left": [], "value": []}
    roots = []

    def node(value: float) -> int:
        for k, v in (("feature", 0), ("threshold", 0.0), ("left", -1), ("value", value)):
            arrays[k].append(v)
        return len(arrays["left"]) - 1

    for _ in range(rounds):
        q = 1 / (1 + np.exp(-raw))
        g, h = y - q, q * (1 - q)

        def best(rows: np.ndarray, g=g, h=h):
            flat = (binned[rows] + offset).ravel()
            hist = [np.bincount(flat, np.repeat(v, d), d * bins).reshape(d, bins) for v in (g[rows], h[rows], np.ones(len(rows)))]
            gl, hl, nl = (v.cumsum(axis=1) for v in hist)
            gt, ht = g[rows].sum(), h[rows].sum()
            gain = gl**2 / (hl + l2) + (gt - gl) ** 2 / (ht - hl + l2) - gt**2 / (ht + l2)
            gain[(nl < least_rows) | (len(rows) - nl < least_rows)] = -np.inf
            k = int(gain.argmax())
            return float(gain.flat[k]), k // bins, k % bins

        rows = np.arange(len(y))
        root = node(float(rate * g.sum() / (h.sum() + l2)))
        roots.append(root)
        open_leaves = [(*best(rows), root, rows)]
        for _ in range(leaves - 1):
            k = max(range(len(open_leaves)), key=lambda i: open_leaves[i][0])
            gain, f, b, at, rows = open_leaves.pop(k)
            if gain <= 1e-9 or b >= len(edges[f]):
                break
            goes = binned[rows, f] > b
            kids = [rows[~goes], rows[goes]]
            first = [node(float(rate * g[r].sum() / (h[r].sum() + l2))) for r in kids][0]
            arrays["feature"][at], arrays["threshold"][at], arrays["left"][at] = f, float(edges[f][b]), first
            open_leaves += [(*best(r), first + i, r) for i, r in enumerate(kids)]
        model = Trees(0.0, np.array([root]), *(np.array(arrays[k]) for k in ("feature", "threshold", "left", "value")))
        raw += model.raw(x)
    return Trees(base, np.array(roots), *(np.array(arrays[k]) for k in ("feature", "threshold", "left", "value")))


def held_out(id_col: str = "doc_id"):
    """Rows kept from fitting: crc32 of the id's decimal text leaves remainder 2 by 4."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, max_rows: int = MAX_TRAINING_ROWS, balanced: bool = False) -> DataFrame:
    """(doc_id, y, text): at most max_rows labelled rows outside the held-out part, one for
    an id, smallest hash of the id first; `balanced` takes up to half of them from each
    label.  The chosen labels are few enough to broadcast."""
    known = (
        labels.select(F.col("doc_id").cast("long"), F.col(label).cast("int").alias("y"))
        .where(F.col("doc_id").isNotNull() & F.col("y").isNotNull() & ~held_out())
        .groupBy("doc_id").agg(F.max("y").alias("y"))
    )

    def first(rows: DataFrame, n: int) -> DataFrame:
        return rows.orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)

    if balanced:
        chosen = first(known.where("y > 0"), max_rows // 2).unionAll(first(known.where("y <= 0"), max_rows // 2))
    else:
        chosen = first(known, max_rows)
    part = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    rows = part.join(F.broadcast(chosen), "doc_id").select("doc_id", "y", "text")
    # ids seldom repeat; a scan of the ids alone tells
    if part.select("doc_id").join(F.broadcast(chosen.select("doc_id")), "doc_id").groupBy("doc_id").count().where("count > 1").isEmpty():
        return rows
    return rows.groupBy("doc_id").agg(F.max("y").alias("y"), F.min("text").alias("text"))


def _with_statistics(df: DataFrame, keep: str) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows = [statistics(t) for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(rows, pa.list_(pa.float64()))], names=["doc_id", keep, "x"])

    return df.mapInArrow(run, f"doc_id long, {keep} int, x array<double>")


def fit_quality(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS, **how) -> Trees:
    """Fit on `labels.quality`; only the statistics of the bounded sample reach the driver."""
    got = sorted(_with_statistics(training_rows(docs, labels, "quality", max_rows), "y").collect(), key=lambda r: r[0])
    x = np.array([r[2] for r in got]).reshape(len(got), len(NAMES))
    return fit_trees(x, np.array([float(r[1] > 0) for r in got]), **how)


def score_quality(docs: DataFrame, trees: Trees, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, score) of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            x = np.array([statistics(t) for t in batch.column(1).to_pylist()]).reshape(len(batch), len(NAMES))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(trees.score(x))], names=["id", "score"])

    part = docs.select(F.col(id_col).cast("long").alias("id"), whole_text(text_col).alias("text"))
    return part.mapInArrow(run, "id long, score double").withColumnRenamed("id", id_col)


def keep_good(docs: DataFrame, trees: Trees, least: float = 0.7) -> DataFrame:
    """The rows of docs whose score is at least `least`, all columns as they were."""
    schema, cols = docs.schema, docs.columns
    at = cols.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = batch.column(at).to_pylist()
            x = np.array([statistics(t or "") for t in texts]).reshape(len(texts), len(NAMES))
            yield batch.filter(pa.array(trees.score(x) >= least))

    return docs.mapInArrow(run, schema)
