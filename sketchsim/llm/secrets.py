"""Secret scans: fixed patterns, and two character Markov models compared.

Three patterns give the base spans.  What they leave of each token (a run of letters,
digits and a few marks, LEAST_TOKEN characters or more) is a secret when a model of random
strings explains its characters better than a model of ordinary words and identifiers, by
more than a threshold on the log-likelihood ratio.  Both are first-order models with
smoothing, fitted on a bounded sample of labelled documents: the random one on what the
patterns mark there, plus strings drawn uniformly from the usual alphabets; the ordinary
one on all other tokens, plus identifiers put together from them.  (The given labels are
of documents, not of spans, so the patterns do the marking.)  Tokens of the ordinary
sample that a first fit takes for random strings are left out of the second.  Each class
of lengths has its threshold, by the false alarm rate over the ordinary tokens.

Spans are in code points, end exclusive.  Null text counts as empty.  Texts are scanned
whole, in time in proportion to their length.  Repeated rows and rows with a null id are
scanned each; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, whole_text

KINDS = ("assign", "access", "hex", "markov")
#: The base patterns and their least lengths.
_ASSIGN = re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]+")
_LONG_HEX = re.compile(r"[0-9a-f]{24,}")  # runs are maximal, so this finds the same runs
LEAST_ASSIGN, LEAST_ACCESS, LEAST_HEX = 6, 20, 24
#: Tokens that the models judge, and where the classes of their lengths begin.
LEAST_TOKEN, LENGTHS = 8, np.array([0, 10, 12, 16, 24, 40])
_TOKEN = re.compile(r"[A-Za-z0-9+/_=-]{8,}")
_WORD = re.compile(r"[A-Za-z0-9+/_=-]{4,}")
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: Most labelled documents that the models are fitted on, strings drawn, and identifiers put together.
MAX_TRAINING_ROWS, DRAWN, COMPOSED = 5_000, 6_000, 4_000
#: Verdicts on tokens that a worker remembers, and the longest token remembered.
MEMO_TOKENS, MEMO_CHARS = 500_000, 32

_CODE = np.full(256, len(ALPHABET), np.int64)
_CODE[np.frombuffer(ALPHABET.encode(), np.uint8)] = np.arange(len(ALPHABET))


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns, each kind leftmost and non-overlapping."""
    out = [(m.start(), m.end(), "assign") for m in _ASSIGN.finditer(text) if len(m[2]) >= LEAST_ASSIGN]
    out += [(m.start(), m.end(), "access") for m in _ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    out += [(m.start(), m.end(), "hex") for m in _LONG_HEX.finditer(text)]
    return out


def _codes(token: str) -> np.ndarray:
    return _CODE[np.frombuffer(token.encode("ascii", "replace"), np.uint8)]


@dataclass
class MarkovPair:
    """ratio[a, b]: log-likelihood ratio, random over ordinary, of b after a; the last
    row is for the start of a token.  thresholds: one for each class of lengths."""

    ratio: np.ndarray
    thresholds: np.ndarray
    memo: dict[str, bool] = field(default_factory=dict)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"memo": {}}

    def score(self, token: str) -> float:
        c = _codes(token)
        return float(self.ratio[-1, c[0]] + self.ratio[c[:-1], c[1:]].sum())

    def is_secret(self, token: str) -> bool:
        got = self.memo.get(token)
        if got is None:
            got = self.score(token) > self.thresholds[_length_class(len(token))]
            if len(token) <= MEMO_CHARS:
                if len(self.memo) >= MEMO_TOKENS:
                    self.memo.clear()
                self.memo[token] = got
        return got


def _length_class(n: int) -> int:
    return int(np.searchsorted(LENGTHS, n, side="right")) - 1


def _log_model(tokens: list[str], smoothing: float) -> np.ndarray:
    """Log probabilities of a first-order model, smoothed by the single characters."""
    k = len(ALPHABET) + 1
    counts = np.zeros((k + 1, k))
    for t in tokens:
        c = _codes(t)
        if len(c):
            counts[-1, c[0]] += 1
            np.add.at(counts, (c[:-1], c[1:]), 1)
    single = counts.sum(axis=0) + 1
    single /= single.sum()
    return np.log((counts + smoothing * single) / (counts.sum(axis=1, keepdims=True) + smoothing))


def _composed(words: list[str], rng: np.random.Generator) -> list[str]:
    """Identifiers of the usual shapes from two or three words."""
    words = [w for w in words if w.isalpha() and len(w) <= 12]
    shapes = (
        "_".join, "-".join, "/".join, lambda w: "_".join(w).upper(), lambda w: w[0].lower() + "".join(x.capitalize() for x in w[1:]),
        lambda w: "".join(x.capitalize() for x in w), lambda w: "_".join(w) + str(rng.integers(0, 100)),
    )
    return [shapes[i % len(shapes)]([words[k] for k in rng.integers(0, len(words), 2 + i % 2)]) for i in range(COMPOSED)] if words else []


def fit_pair(secrets: list[str], ordinary: list[str], seed: int = 5, smoothing: float = 20.0, false_rate: float = 1e-3) -> MarkovPair:
    """Thresholds are the ordinary tokens' quantiles at the false alarm rate, at least 3."""
    rng = np.random.default_rng(seed)
    groups = [list(x) for x in (ALPHABET[:62], ALPHABET[26:62], ALPHABET[:64], "0123456789abcdef", ALPHABET[:52])]
    drawn = ["".join(rng.choice(groups[i % len(groups)], rng.integers(LEAST_TOKEN, 48))) for i in range(DRAWN)]
    usual = ordinary + _composed(ordinary, rng)

    def fitted(tokens: list[str]) -> MarkovPair:
        return MarkovPair(_log_model(secrets + drawn, smoothing) - _log_model(tokens, smoothing), np.full(len(LENGTHS), np.inf))

    first = fitted(usual)
    per_char = float(np.quantile([first.score(t) / len(t) for t in drawn], 0.05))
    usual = [t for t in usual if len(t) < LEAST_TOKEN or first.score(t) / len(t) < per_char]
    pair = fitted(usual)
    scores: list[list[float]] = [[] for _ in LENGTHS]
    for t in usual:
        if len(t) >= LEAST_TOKEN:
            scores[_length_class(len(t))].append(pair.score(t))
    pair.thresholds = np.array([max(3.0, float(np.quantile(x, 1 - false_rate)) if x else 3.0) for x in scores])
    return pair


def _outside(taken: list[tuple[int, int]], start: int, end: int) -> list[tuple[int, int]]:
    """What is left of a stretch beside sorted spans that do not overlap."""
    out, k = [], bisect_right(taken, (start, start))
    k -= bool(k and taken[k - 1][1] > start)
    while k < len(taken) and taken[k][0] < end:
        if taken[k][0] > start:
            out.append((start, taken[k][0]))
        start, k = max(start, taken[k][1]), k + 1
    return [*out, (start, end)] if start < end else out


def _merged(spans: list[tuple[int, int, str]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for s, e in sorted((s, e) for s, e, _ in spans):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(e, out[-1][1]))
        else:
            out.append((s, e))
    return out


def fit_secrets(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> MarkovPair:
    """Fit on at most max_rows labelled documents, smallest hash of the id first, one text
    for an id.  The executors return the different tokens of the sample, marked or not."""
    chosen = labels.select(F.col("doc_id").cast("long")).where("doc_id is not null").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    part = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text")).join(F.broadcast(chosen), "doc_id")
    part = part.groupBy("doc_id").agg(F.min("text").alias("text")).select("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 512):
            secrets, words = set(), set()
            for text in batch.column(0).to_pylist():
                spans = base_spans(text)
                secrets |= {m[2] if (m := _ASSIGN.fullmatch(text[s:e])) else text[s:e] for s, e, _ in spans}
                taken = _merged(spans)
                for m in _WORD.finditer(text):
                    words |= {text[s:e] for s, e in _outside(taken, m.start(), m.end()) if e - s >= 4} if taken else {m.group()}
            found = [*secrets, *words]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.string()), pa.array([True] * len(secrets) + [False] * len(words), pa.bool_())], names=["token", "marked"])

    got = part.mapInArrow(run, "token string, marked boolean").distinct().collect()
    return fit_pair(sorted(r[0] for r in got if r[1]), sorted(r[0] for r in got if not r[1]))


def markov_spans(text: str, base: list[tuple[int, int, str]], pair: MarkovPair) -> list[tuple[int, int, str]]:
    """What lies outside the base spans and the models take for secrets."""
    out, taken = [], _merged(base)
    for m in _TOKEN.finditer(text):
        for s, e in _outside(taken, m.start(), m.end()) if taken else (m.span(),):
            if e - s >= LEAST_TOKEN and pair.is_secret(text[s:e]):
                out.append((s, e, "markov"))
    return out


def scan_secrets(docs: DataFrame, pair: MarkovPair, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, base, found): arrays of struct<kind, start, end> of every whole text,
    found being the base spans and the models' spans, by start and kind."""
    rank = {k: i for i, k in enumerate(KINDS)}

    def listed(spans) -> list[dict]:
        return [{"kind": k, "start": s, "end": e} for s, e, k in sorted(spans, key=lambda x: (x[0], rank[x[2]], x[1]))]

    span = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 512):
            col = batch.column(1)
            # what no pattern and no token can match is settled in Arrow
            might = pc.or_(
                pc.match_substring_regex(col, r"(?i)(password|passwd|secret|token|api_?key)|AKIA"),
                pc.match_substring_regex(col, r"[A-Za-z0-9+/_=-]{8}"),
            ).to_pylist()
            base, found = [], []
            for i, m in enumerate(might):
                text = col[i].as_py() if m else ""
                own = base_spans(text)
                base.append(listed(own))
                found.append(listed(own + markov_spans(text, own, pair)) if m else [])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(base, span), pa.array(found, span)], names=["id", "base", "found"])

    kind = "array<struct<kind:string,start:bigint,`end`:bigint>>"
    part = docs.select(F.col(id_col).cast("long").alias("id"), whole_text(text_col).alias("text"))
    return part.mapInArrow(run, f"id long, base {kind}, found {kind}").withColumnRenamed("id", id_col)


def digests(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    def joined(col: str):
        return F.array_join(F.transform(col, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")

    def count(kind: str):
        return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return found.select(id_col, *[count(k) for k in KINDS[:3]], F.sha2(F.encode(joined("base"), "utf-8"), 256).alias("base_sha256"), joined("found").alias("spans"))
