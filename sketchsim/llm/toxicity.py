"""Toxicity grades by cumulative-link ordinal regression.

P(grade > k) = sigmoid(w.x - c_k): one weight vector, ordered thresholds.  x counts the
different words of a text by themselves and by their beginnings, beside the logarithm
of their number; only features whose frequency differs between the labels are kept.
As w.x is a sum over different words, a word's share is found once and remembered.

`labels.toxic` is 0 or 1.  Severity grades are made from it: 0 for clean, and for the
toxic half-split by density (1 mild, 2 severe), where density is the share of words that
occur at least four times as often in toxic as in clean texts.  The sample is halved, and
each half's texts are graded by the words that mark the other half.

Fitting takes a bounded sample of labelled rows (`max_rows`, by hash of the id) outside
the held-out part; scoring reads every whole text.  Null text counts as empty.  With no
toxic row in the sample every text gets grade 0.  Repeated rows and rows with a null id
are scored each; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, whole_text
from .gbdt import training_rows

#: Most labelled rows to fit on, grades, and most features kept.
MAX_TRAINING_ROWS, GRADES, MAX_FEATURES = 10_000, 3, 4_000
WORD = re.compile(r"[^\W\d_]+")
#: Words that a worker remembers before it starts anew.
MEMO_WORDS = 500_000


def words_of(text: str) -> set[str]:
    return set(WORD.findall(text.lower()))


def features(word: str) -> list[str]:
    """A word as a whole, and its beginnings of three to eight letters."""
    return [word + "$", *(word[:n] for n in range(3, min(8, len(word)) + 1))]


@dataclass
class OrdinalModel:
    weights: dict[str, float]
    length_weight: float
    cuts: np.ndarray
    memo: dict[str, float] = field(default_factory=dict)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"memo": {}}

    def share(self, word: str) -> float:
        got = self.memo.get(word)
        if got is None:
            if len(self.memo) >= MEMO_WORDS:
                self.memo.clear()
            weights = self.weights
            got = self.memo[word] = sum(weights[f] for f in features(word) if f in weights)
        return got

    def exceed(self, text: str) -> np.ndarray:
        """P(grade > k) for each k."""
        words = words_of(text)
        known = self.memo.get
        shares = list(map(known, words))
        if None in shares:
            shares = list(map(self.share, words))
        x = self.length_weight * math.log1p(len(words)) + math.fsum(shares)
        return 1 / (1 + np.exp(-np.clip(x - self.cuts, -40, 40)))


@dataclass
class Bags:
    """Texts as word numbers: row r holds words[starts[r]:starts[r + 1]], each once, with counts."""

    vocabulary: list[str]
    starts: np.ndarray
    words: np.ndarray
    counts: np.ndarray

    @classmethod
    def of(cls, bags: Iterable[dict[str, int]]) -> Bags:
        numbers: dict[str, int] = {}
        words, counts, sizes = [], [], []
        for bag in bags:
            words.append(np.array([numbers.setdefault(w, len(numbers)) for w in bag], np.int32))
            counts.append(np.array(list(bag.values()), np.int32))
            sizes.append(len(bag))
        none = [np.empty(0, np.int32)]
        return cls(list(numbers), np.r_[0, np.cumsum(sizes)].astype(np.int64), np.concatenate(words or none), np.concatenate(counts or none))

    def rows(self) -> np.ndarray:
        """The row of each entry."""
        return np.repeat(np.arange(len(self.starts) - 1), np.diff(self.starts))


class _Features:
    """The features of each vocabulary word, by number; texts are expanded some at a time."""

    def __init__(self, bags: Bags) -> None:
        at: dict[str, int] = {}
        lists = [np.array([at.setdefault(f, len(at)) for f in features(w)], np.int32) for w in bags.vocabulary]
        self.bags, self.names = bags, list(at)
        self.size = np.array([len(x) for x in lists], np.int64)
        self.begin = np.r_[0, np.cumsum(self.size)]
        self.flat = np.concatenate(lists or [np.empty(0, np.int32)])

    def counted(self, kept: np.ndarray | None = None, rows: int = 500) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(row, feature, count) of some texts at a time; kept: new number of a feature, or -1."""
        starts, total = self.bags.starts, max(1, len(self.names))
        for lo in range(0, len(starts) - 1, rows):
            sizes = np.diff(starts[lo : lo + rows + 1])
            words = self.bags.words[starts[lo] : starts[lo] + sizes.sum()]
            n = self.size[words]
            slot = np.repeat(self.begin[words] - np.r_[0, np.cumsum(n)[:-1]], n) + np.arange(n.sum()) if len(n) else np.empty(0, np.int64)
            row, feature = np.repeat(np.repeat(np.arange(lo, lo + len(sizes)), sizes), n), self.flat[slot].astype(np.int64)
            if kept is not None:
                feature = kept[feature]
                row, feature = row[feature >= 0], feature[feature >= 0]
            pair, count = np.unique(row * total + feature, return_counts=True)
            yield pair // total, pair % total, count


def differing(seen: np.ndarray, positive: np.ndarray, most: int = MAX_FEATURES, least_docs: int = 4) -> np.ndarray:
    """The features whose document frequency differs most between the two classes, by the
    log-likelihood ratio of independence (over 12, about one in two thousand).  seen: a row
    for each class, (outside, inside), of documents with each feature."""
    totals = np.array([(~positive).sum(), positive.sum()], float)
    p = seen.sum(axis=0) / totals.sum()
    ratio = np.zeros(seen.shape[1])
    for with_it, total in zip(seen, totals, strict=True):
        for k, q in ((with_it, p), (total - with_it, 1 - p)):
            with np.errstate(divide="ignore", invalid="ignore"):
                ratio += np.where(k > 0, 2 * k * np.log(k / (total * q)), 0.0)
    ok = np.nonzero((ratio > 12) & (seen.sum(axis=0) >= least_docs))[0]
    return ok[np.lexsort((ok, -ratio[ok]))][:most]


def fit_ordinal(bags: Bags, grades: np.ndarray, grade_count: int = GRADES, epochs: int = 25, rate: float = 0.15, l2: float = 1e-4, seed: int = 3, batch: int = 8) -> OrdinalModel:
    """AdaGrad in small batches on the negative log-likelihood of the grades, weights
    shared over the thresholds, which are kept in order.  Rows over grade 0 count more, by
    the root of how much rarer they are."""
    known, positive = _Features(bags), grades > 0
    names, seen = known.names, np.zeros((2, len(known.names)))
    for row, feature, _ in known.counted():
        for side in (0, 1):
            seen[side] += np.bincount(feature[positive[row] == side], minlength=len(names))
    kept = differing(seen, positive)
    new = np.full(len(names), -1)
    new[kept] = np.arange(len(kept))
    row, feature, count = (np.concatenate(x) for x in zip(*known.counted(new), strict=True))
    begin = np.searchsorted(row, np.arange(len(grades) + 1))
    length = np.log1p(np.diff(bags.starts))
    weights, squares = np.zeros(len(kept) + 1), np.full(len(kept) + 1, 1e-6)
    cuts, cut_squares = np.arange(1.0, grade_count), np.full(grade_count - 1, 1e-6)
    heavy = max(1.0, float(np.sqrt((~positive).sum() / max(1, positive.sum()))))
    rng = np.random.default_rng(seed)
    for epoch in range(epochs):
        pace = rate / (1 + epoch / 8)
        turn = rng.permutation(len(grades))
        for lo in range(0, len(turn), batch):
            rows = turn[lo : lo + batch]
            size = begin[rows + 1] - begin[rows]
            at = np.repeat(begin[rows] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(size.sum())
            which = np.repeat(np.arange(len(rows)), size)
            ids, k, g = feature[at], count[at], grades[rows]
            x = np.bincount(which, weights[ids] * k, len(rows)) + weights[-1] * length[rows]
            over = 1 / (1 + np.exp(-np.clip(x[:, None] - cuts, -30, 30)))
            bounds = np.concatenate([np.ones((len(rows), 1)), over, np.zeros((len(rows), 1))], axis=1)
            upper, lower = bounds[np.arange(len(rows)), g], bounds[np.arange(len(rows)), g + 1]
            p = np.maximum(upper - lower, 1e-6)
            counted = np.where(g > 0, heavy, 1.0)
            du, dl = counted * upper * (1 - upper) / p, counted * lower * (1 - lower) / p
            touched, place = np.unique(ids, return_inverse=True)
            step = np.bincount(place, -(du - dl)[which] * k, len(touched)) + l2 * weights[touched]
            squares[touched] += step**2
            weights[touched] -= pace * step / np.sqrt(squares[touched])
            last = -((du - dl) * length[rows]).sum() + l2 * weights[-1]
            squares[-1] += last**2
            weights[-1] -= pace * last / np.sqrt(squares[-1])
            cut_step = np.bincount(g[g > 0] - 1, du[g > 0], grade_count - 1) - np.bincount(g[g < grade_count - 1], dl[g < grade_count - 1], grade_count - 1)
            cut_squares += cut_step**2
            cuts = np.sort(cuts - pace * cut_step / np.sqrt(cut_squares))
    return OrdinalModel({names[f]: float(weights[i]) for i, f in enumerate(kept.tolist()) if weights[i]}, float(weights[-1]), cuts)


def severity_grades(toxic: np.ndarray, bags: Bags) -> np.ndarray:
    """Grades 0, 1, 2 from the two-valued label and the density of marked words, the marks
    of each half of the texts being found in the other."""
    rows, half = bags.rows(), np.arange(len(toxic)) % 2
    density = np.zeros(len(toxic))
    for side in (0, 1):
        from_it = half[rows] != side
        inside, outside = (np.bincount(bags.words[from_it & (toxic[rows] == t)], minlength=len(bags.vocabulary)) for t in (1, 0))
        n_in, n_out = max(1, int(toxic[half != side].sum())), max(1, int((1 - toxic[half != side]).sum()))
        marked = (inside >= 3) & (inside / n_in >= 4 * (outside + 0.5) / n_out)
        hits = np.bincount(rows, bags.counts * marked[bags.words], len(toxic)) / np.maximum(1, np.bincount(rows, bags.counts, len(toxic)))
        density[half == side] = hits[half == side]
    grades = toxic.astype(np.int64)
    if toxic.any():
        grades[(toxic == 1) & (density > np.median(density[toxic == 1]))] = 2
    return grades


def fit_toxicity(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> OrdinalModel:
    """Fit on `labels.toxic`, with as many toxic as clean rows where there are enough; the
    executors return word counts of the sample only, and the driver keeps word numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            bags = [Counter(WORD.findall(t.lower())) for t in batch.column(2).to_pylist()]
            words, counts = pa.array([" ".join(b) for b in bags], pa.string()), pa.array([list(b.values()) for b in bags], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), words, counts], names=["doc_id", "y", "words", "counts"])

    rows = training_rows(docs, labels, "toxic", max_rows, balanced=True).mapInArrow(run, "doc_id long, y int, words string, counts array<int>").orderBy("doc_id")
    toxic: list[int] = []

    def read() -> Iterator[dict[str, int]]:
        for r in rows.toLocalIterator():
            toxic.append(int(r[1] > 0))
            yield dict(zip(r[2].split(" "), r[3], strict=True)) if r[2] else {}

    bags = Bags.of(read())
    if not any(toxic):
        return OrdinalModel({}, 0.0, np.full(GRADES - 1, 10.0))
    return fit_ordinal(bags, severity_grades(np.array(toxic), bags))


def score_toxicity(docs: DataFrame, model: OrdinalModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, expected_severity, grade, toxic) of every whole text: the mean grade,
    the likeliest side of each threshold counted up, and whether that is over zero."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            over = np.array([model.exceed(t) for t in batch.column(1).to_pylist()]).reshape(len(batch), -1)
            grade = (over >= 0.5).sum(axis=1)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(over.sum(axis=1)), pa.array(grade.astype(np.int32)), pa.array(grade > 0)],
                names=["id", "expected_severity", "grade", "toxic"],
            )

    part = docs.select(F.col(id_col).cast("long").alias("id"), whole_text(text_col).alias("text"))
    return part.mapInArrow(run, "id long, expected_severity double, grade int, toxic boolean").withColumnRenamed("id", id_col)
