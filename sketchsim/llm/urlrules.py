"""URL filters: given host-and-path rules first, then mined token combinations.

URLs become token sets (host words and labels, path segments, extension, query keys).
FP-growth over labelled URLs finds token combinations that go with the label `block`;
rules below a support or a confidence fall, and so do rules that a shorter rule of no
less confidence covers.  Matching uses an inverted index from token to rules: a URL
tallies the rules its tokens name, and a rule fires when all its tokens are present.

A given rule is (host, path): it fits its host and all subdomains where the URL's path
starts with the rule's; the longest wins, and its verdict stands over the mined ones.

A null URL or one without `://` has an empty host and path and no token, so it is
allowed unless a given rule says otherwise.  URLs are read whole.  Repeated rows and rows
with a null id are judged each; an empty table gives an empty one; other columns are
ignored.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The given rules (host, path, verdict).
GIVEN = (
    ("net", "/", "block"),
    ("example.net", "/en/", "allow"),
    ("example.com", "/de/", "block"),
    ("org", "/fr/", "allow"),
)
#: Words of a host that label a URL `block` where no label and no given rule does.
SEEDS = ("spam", "pills", "casino", "viagra", "porn", "xxx", "adult", "betting", "loans", "replica")
#: Most labelled URLs that rules are mined from, and the bounds of a rule.
MAX_TRAINING_ROWS, MIN_SUPPORT, MIN_CONFIDENCE = 50_000, 0.001, 0.9
_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
_HOST, _PATH = re.compile(r"[^/?#]*"), re.compile(r"[^?#]*")


def host_and_path(url: str | None) -> tuple[str, str, str]:
    """(host, path, the rest)."""
    at = url.find("://") if url else -1
    if at < 0:
        return "", "", ""
    rest = url[at + 3 :]
    host = _HOST.match(rest).group()
    path = _PATH.match(rest, len(host)).group()
    return host.translate(_LOWER), path, rest[len(host) + len(path) :]


def tokens(url: str | None) -> list[str]:
    """Sorted different tokens: w: host word, h: registered name, s: path segment in
    letters, x: extension, q: query key."""
    host, path, rest = host_and_path(url)
    labels = [x for x in host.partition(":")[0].split(".") if x]
    out = {f"w:{w}" for label in labels[:-1] for w in label.split("-") if w} | ({f"h:{'.'.join(labels[-2:])}"} if labels else set())
    for part in path.split("/"):
        name, _, ext = part.partition(".")
        out |= {f"s:{name.lower()}"} if name.isalpha() else set()
        out |= {f"x:{ext.lower()}"} if ext.isalpha() else set()
    query = rest.partition("#")[0].lstrip("?")
    return sorted(out | {f"q:{p.partition('=')[0]}" for p in query.split("&") if p})


@dataclass
class UrlRules:
    """Mined rules as (tokens, confidence, support), and their inverted index."""

    rules: list[tuple[tuple[str, ...], float, float]]
    given: tuple[tuple[str, str, str], ...] = GIVEN

    def __post_init__(self) -> None:
        self.index: dict[str, list[int]] = defaultdict(list)
        for i, (needs, _, _) in enumerate(self.rules):
            for t in needs:
                self.index[t].append(i)

    def mined(self, url: str | None) -> bool:
        tally: dict[int, int] = defaultdict(int)
        for t in tokens(url):
            for i in self.index.get(t, ()):
                tally[i] += 1
                if tally[i] == len(self.rules[i][0]):
                    return True
        return False

    def judge(self, url: str | None) -> tuple[str, str, str | None, str]:
        """(host, path, given rule or None, verdict)."""
        host, path, _ = host_and_path(url)
        fits = [(len(h + p), h + p, v) for h, p, v in self.given if (host == h or host.endswith("." + h)) and path.startswith(p)]
        if fits:
            _, rule, verdict = max(fits)
            return host, path, rule, verdict
        return host, path, None, "block" if self.mined(url) else "allow"


def label_urls(urls: DataFrame, url_col: str = "url", seeds: tuple[str, ...] = SEEDS, given: tuple[tuple[str, str, str], ...] = GIVEN) -> DataFrame:
    """(url, label), label `block` or `allow`: the verdict of the given rule that covers the
    URL; else `block` where a word of the host is a seed."""
    rules, words = UrlRules([], given), {f"w:{w}" for w in seeds}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            said = []
            for u in batch.column(0).to_pylist():
                _, _, rule, verdict = rules.judge(u)
                said.append(verdict if rule or words.isdisjoint(tokens(u)) else "block")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(said, pa.string())], names=["url", "label"])

    return urls.select(F.col(url_col).cast("string").alias("url")).mapInArrow(run, "url string, label string")


def mine_rules(labelled: DataFrame, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, max_rows: int = MAX_TRAINING_ROWS) -> UrlRules:
    """Mine (url, label) rows; at most max_rows different URLs, smallest hash first.

    The rules that reach the driver are bounded by the support over that sample."""
    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)
            made = [["=block" if label == "block" else "=allow", *tokens(u)] for u, label in rows]
            yield pa.RecordBatch.from_arrays([pa.array(made, pa.list_(pa.string()))], names=["items"])

    sample = labelled.where("url is not null").select("url", "label").distinct().orderBy(F.xxhash64("url"), "url", "label").limit(max_rows)
    items = sample.mapInArrow(split, "items array<string>").repartition(8)
    if not items.take(1):
        return UrlRules([])
    model = FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence).fit(items)
    found = (
        model.associationRules.where((F.size("consequent") == 1) & (F.col("consequent")[0] == "=block"))
        .where(~F.array_contains("antecedent", "=allow"))
        .select(F.array_sort("antecedent").alias("needs"), "confidence", "support")
    )
    rules: list[tuple[tuple[str, ...], float, float]] = []
    kept: dict[frozenset, float] = {}
    for needs, confidence, support in sorted(map(tuple, found.collect()), key=lambda r: (len(r[0]), r[0])):
        own = frozenset(needs)
        if not any(k < own and c >= confidence for k, c in kept.items()):
            kept[own] = confidence
            rules.append((tuple(needs), confidence, support))
    return UrlRules(rules)


def judge_urls(urls: DataFrame, rules: UrlRules, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id_col, host, path, rule, verdict) of every URL; one pass, nothing shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            said = [rules.judge(u) for u in batch.column(1).to_pylist()]
            cols = [pa.array([s[k] for s in said], pa.string()) for k in range(4)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], names=["id", "host", "path", "rule", "verdict"])

    part = urls.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("url"))
    return part.mapInArrow(run, "id long, host string, path string, rule string, verdict string").withColumnRenamed("id", id_col)
