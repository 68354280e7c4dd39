"""Benchmark decontamination under edit distance over words.

Every item is a word string.  A random walk maps it to a longer string: at each step
the current word is written down and a coin tossed by (step, word) decides whether to
move on; strings a few edits apart fall into step again, so their walks agree in most
places.  Tables keyed by a few sampled places of several such walks hold the items;
item-sized windows of a document look their own walks up, and what meets is verified
by the exact edit distance.  For each class of lengths the number of walks is raised
until all its items with the most edits allowed, made at random, are found at the target
rate, for each kind of edits.  Where no number does, and for long items, every window
laid is verified without walks.

Windows are laid where a match can lie at all: an item within d edits shares at least
n - q + 1 - q d of its word q-grams with the text, on diagonals at most 2 d apart, so
only windows on diagonals with that many shared q-grams are walked.  This count loses
no match, and leaves nearly nothing to do in a clean text.

Words are what white space parts, in lower case and without punctuation at the ends.
Items under `min_words` words are no evidence within a longer text: they match a text
that consists of just these words.  Items without words match nothing.

Null text counts as empty.  Texts are read whole.  Repeated documents are judged each,
rows with a null doc_id too; repeated items are held once, items with a null id are left
out.  Empty tables, of documents or items, give or remove nothing.  Other columns of
documents, whatever their names, are ignored or passed on.
"""

from __future__ import annotations

import string
from collections import defaultdict
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import whole_text, written

#: Characters that are not part of a word at its ends.
AROUND = string.punctuation + "\u2018\u2019\u201c\u201d\u00ab\u00bb\u00bf\u00a1\u2026\u2013\u2014\u2022\u00b7"
#: Share of an item's words that may be edited, and the least words of an item.
MAX_EDITS, MIN_WORDS = 0.2, 5
#: Characters of benchmark text that one pass over the documents carries along.
BLOCK_CHARS = 4_000_000
#: Bits of the table that tells most foreign q-grams at one look.
SIEVE_BITS = 20
SAMPLED, TABLES_PER_WALK, TARGET_RECALL, MOST_WALKS = 4, 4, 0.98, 64
#: Least trials of a class of lengths, and the longest items that walks are tried for.
LEAST_TRIALS, LONGEST_WALKED = 400, 256


def split_words(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """(words of all texts in a row, where each text begins and the last ends)."""
    lists = pc.utf8_split_whitespace(pc.utf8_lower(pc.fill_null(texts.cast(pa.string()), "")))
    flat = pc.utf8_trim(lists.flatten(), AROUND)
    keep = pc.not_equal(flat, "").to_numpy(zero_copy_only=False)
    ends = np.r_[0, np.cumsum(keep)]
    offsets = lists.offsets.to_numpy()
    return flat.filter(pa.array(keep)), ends[offsets - offsets[0]]


def words_of(text: str) -> list[str]:
    return split_words(pa.array([text]))[0].to_pylist()


def _mixed(x: np.ndarray, salt: int) -> np.ndarray:
    """A 64-bit mixer over unsigned arrays (constants of splitmix64)."""
    with np.errstate(over="ignore"):
        x = x + np.uint64((salt * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def walk(windows: np.ndarray, seed: int) -> np.ndarray:
    """Random-walk embedding of each row of word numbers: (rows, n) -> (rows, 3 n)."""
    rows, n = windows.shape
    padded = np.concatenate([windows, np.full((rows, 1), -2, np.int64)], axis=1)
    at, every = np.zeros(rows, np.int64), np.arange(rows)
    out = np.empty((rows, 3 * n), np.int64)
    for step in range(3 * n):
        word = padded[every, at]
        out[:, step] = word
        coin = _mixed(word.view(np.uint64), seed * 1_000_003 + step + 1) & np.uint64(1)
        at = np.minimum(at + coin.astype(np.int64), n)
    return out


@lru_cache(maxsize=100_000)
def _places(seed: int, n: int) -> tuple[np.ndarray, ...]:
    """The sampled places of each table for items of n words."""
    rng = np.random.default_rng([seed, n])
    return tuple(rng.choice(3 * n, min(SAMPLED, 3 * n), replace=False) for _ in range(TABLES_PER_WALK))


def bit_samples(windows: np.ndarray, sizes: np.ndarray, walks: int) -> Iterator[np.ndarray]:
    """Table keys of each window (padded by -2 to one width): a hash of the sampled
    places of its walks.  One array a table, the tables of a walk in a row."""
    for seed in range(walks):
        out = walk(windows, seed).view(np.uint64)
        keys = np.repeat(sizes.astype(np.uint64)[None, :], TABLES_PER_WALK, axis=0)
        for n in np.unique(sizes).tolist():
            rows = np.nonzero(sizes == n)[0]
            for table, places in enumerate(_places(seed, n)):
                key = keys[table, rows]
                for p in places:
                    key = _mixed(key ^ out[rows, p], seed * TABLES_PER_WALK + table + 7)
                keys[table, rows] = key
        yield from keys


def _gram_keys(words: list[np.ndarray]) -> np.ndarray:
    """A hash of q word numbers in a row; q-grams that share one only widen the search."""
    key = np.zeros(len(words[0]), np.uint64)
    for w in words:
        key = _mixed(key ^ (w.view(np.uint64) + np.uint64(1)), 3)
    return key.view(np.int64)


def _slot(keys: np.ndarray) -> np.ndarray:
    return ((keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - SIEVE_BITS)).astype(np.int64)


def _class(n: int) -> int:
    """Lengths of one class differ by less than a fifth."""
    return int(4 * np.log2(n))


def _edited(words: list[int], d: int, kind: int, rng: np.random.Generator) -> list[int]:
    """A copy with d random edits: replaced, inserted, deleted, or (3) any; cut or filled
    to its old length by foreign words."""
    own = list(words)
    for _ in range(d):
        k, at = kind if kind < 3 else int(rng.integers(3)), int(rng.integers(len(own)))
        if k == 0:
            own[at] = -1
        elif k == 1:
            own.insert(at, -1)
        elif len(own) > 1:
            del own[at]
    return (own + [-1] * d)[: len(words)]


def edit_distance_within(item: list[int], text: list[int]) -> tuple[int, int]:
    """(distance, end): least edits turning `item` into some stretch of `text`."""
    if len(item) > LONGEST_WALKED:  # the same rows, a row at once
        own, up = np.array(item), np.arange(len(item) + 1)
        line = up.copy()
        best, end = len(item), 0
        for j, word in enumerate(text, 1):
            new = np.r_[0, np.minimum(line[1:] + 1, line[:-1] + (own != word))]
            line = np.minimum.accumulate(new - up) + up
            if line[-1] < best:
                best, end = int(line[-1]), j
        return best, end
    row = list(range(len(item) + 1))
    best, end = row[-1], 0
    for j, word in enumerate(text, 1):
        last, row[0] = row[0], 0
        for i, own in enumerate(item, 1):
            last, row[i] = row[i], min(last + (own != word), row[i] + 1, row[i - 1] + 1)
        if row[-1] < best:
            best, end = row[-1], j
    return best, end


class Leaks:
    """The index of a block of benchmark items; `find` reports one text's matches."""

    def __init__(self, items: list[tuple[int, str]], max_edits: float = MAX_EDITS, min_words: int = MIN_WORDS, target: float = TARGET_RECALL) -> None:
        self.vocab: dict[str, int] = {}
        self.items: list[tuple[int, list[int], int, int, int]] = []  # id, words, d, q, shared
        #: Items too short to be found inside a text, by their words.
        self.short: dict[tuple[int, ...], list[int]] = defaultdict(list)
        self.min_words = min_words
        grams: dict[int, dict[int, list]] = defaultdict(lambda: defaultdict(list))
        for item_id, text in items:
            words = [self.vocab.setdefault(w, len(self.vocab)) for w in words_of(text)]
            n = len(words)
            if n < min_words:
                if n:
                    self.short[tuple(words)].append(item_id)
                continue
            d = int(max_edits * n)
            q = next((q for q in (3, 2, 1) if n - q + 1 - q * d >= 1), 0)
            if not q:
                raise ValueError("max_edits is too large for word q-grams; take less than a half")
            ids = np.array(words, np.int64)
            for j, key in enumerate(_gram_keys([ids[o : n - q + 1 + o] for o in range(q)]).tolist()):
                grams[q][key].append((len(self.items), j))
            self.items.append((item_id, words, d, q, n - q + 1 - q * d))
        self.words = pa.array(list(self.vocab), pa.string())
        del self.vocab
        self.grams, self.sieve = {}, {}
        for q, found in grams.items():
            keys = np.array(list(found), np.int64)
            order = np.argsort(keys)
            lists = list(found.values())
            flat = [x for k in order for x in lists[k]]
            starts = np.r_[0, np.cumsum([len(lists[k]) for k in order])]
            self.grams[q] = (keys[order], starts, np.array([x[0] for x in flat]), np.array([x[1] for x in flat]))
            self.sieve[q] = np.zeros(1 << SIEVE_BITS, bool)
            self.sieve[q][_slot(keys)] = True
        self.need = np.array([x[4] for x in self.items], np.int64)
        classes = defaultdict(list)
        for i, x in enumerate(self.items):
            classes[_class(len(x[1]))].append(i)
        #: For each class the walks of its tables, 0 where all windows are verified.
        self.walks = {c: self._walks_for(held, target) for c, held in classes.items()}
        self.tables = {c: self._tables(held, self.walks[c]) for c, held in classes.items()}

    def _walks_for(self, held: list[int], target: float) -> int:
        """The fewest walks that find a class's items with all allowed edits at the target
        rate, for each kind of edits; 0 if none does."""
        longest = max(len(self.items[i][1]) for i in held)
        if longest > LONGEST_WALKED:
            return 0
        rng = np.random.default_rng(11)
        tried = held * (1 + (LEAST_TRIALS - 1) // len(held))
        pairs = np.full((4 * len(tried), 2, longest), -2, np.int64)
        for row, (kind, i) in zip(pairs, ((kind, i) for kind in range(4) for i in tried), strict=True):
            _, words, d, _, _ = self.items[i]
            row[0, : len(words)], row[1, : len(words)] = words, _edited(words, d, kind, rng)
        sizes = np.array([len(self.items[i][1]) for i in tried] * 4)
        kinds = np.repeat(np.arange(4), len(tried))
        for seed in range(MOST_WALKS):
            out = walk(pairs.reshape(-1, longest), seed).reshape(len(pairs), 2, -1)
            met = np.zeros(len(pairs), bool)
            for n in np.unique(sizes).tolist():
                rows = np.nonzero(sizes == n)[0]
                for places in _places(seed, n):
                    met[rows] |= (out[rows][:, 0, places] == out[rows][:, 1, places]).all(axis=1)
            pairs, sizes, kinds = pairs[~met], sizes[~met], kinds[~met]
            if np.bincount(kinds, minlength=4).max() <= (1 - target) * len(tried):
                return seed + 1
        return 0

    def _tables(self, held: list[int], walks: int) -> list[dict[int, list[int]]]:
        """For each table of a class its items by key; the key knows the size."""
        sizes = np.array([len(self.items[i][1]) for i in held])
        windows = np.full((len(sizes), sizes.max()), -2, np.int64)
        for row, i in zip(windows, held, strict=True):
            row[: len(self.items[i][1])] = self.items[i][1]
        tables = []
        for key in bit_samples(windows, sizes, walks):
            filed = defaultdict(list)
            for i, k in zip(held, key.tolist(), strict=True):
                filed[k].append(i)
            tables.append(dict(filed))
        return tables

    def _hits(self, ids: np.ndarray, offsets: np.ndarray) -> dict[tuple[int, int], list[tuple[int, int]]]:
        """(text, item) -> [(diagonal, item place)] of shared q-grams, for the pairs
        that share enough of them.  `ids` holds several texts, each ended by -1."""
        out = {}
        for q, (keys, starts, items, places) in self.grams.items():
            n = len(ids) - q + 1
            if n <= 0:
                continue
            known = ids >= 0
            pos = np.nonzero(np.logical_and.reduce([known[o : o + n] for o in range(q)]))[0]
            key = _gram_keys([ids[pos + o] for o in range(q)])
            maybe = self.sieve[q][_slot(key)]
            pos, key = pos[maybe], key[maybe]
            at = np.searchsorted(keys, key)
            at[at == len(keys)] = 0
            same = keys[at] == key
            pos, at = pos[same], at[same]
            count = starts[at + 1] - starts[at]
            if not len(count):
                continue
            slot = np.repeat(starts[at] - np.r_[0, np.cumsum(count)[:-1]], count) + np.arange(count.sum())
            item, place, pos = items[slot], places[slot], np.repeat(pos, count)
            text = np.searchsorted(offsets, pos, side="right") - 1
            pair, which, total = np.unique(text * len(self.items) + item, return_inverse=True, return_counts=True)
            enough = total >= self.need[pair % len(self.items)]
            for k in np.nonzero(enough[which])[0].tolist():
                t = int(text[k])
                out.setdefault((t, int(item[k])), []).append((int(pos[k] - offsets[t] - place[k]), int(place[k])))
        return out

    def _starts(self, i: int, found: list[tuple[int, int]]) -> set[int]:
        """Where windows start that share enough different q-grams with item i."""
        _, _, d, _, need = self.items[i]
        found.sort()
        lo, inside, good = 0, defaultdict(int), set()
        for hi, (diagonal, j) in enumerate(found):
            inside[j] += 1
            while found[lo][0] < diagonal - 2 * d:
                j0 = found[lo][1]
                inside[j0] -= 1
                if not inside[j0]:
                    del inside[j0]
                lo += 1
            if len(inside) >= need:
                good.add(diagonal)
                if len(inside) == need:
                    good.update(x[0] for x in found[lo:hi])
        return good

    def find_all(self, texts: pa.Array) -> list[list[tuple[int, int, int, int]]]:
        """For each text (item id, first word, words, distance) of each item's best match."""
        words, begins = split_words(texts)
        got = pc.fill_null(pc.index_in(words, value_set=self.words), -1).to_numpy(zero_copy_only=False).astype(np.int64)
        ids = np.full(len(got) + len(texts), -1, np.int64)  # each text is ended by -1
        ids[np.arange(len(got)) + np.repeat(np.arange(len(texts)), np.diff(begins))] = got
        offsets = begins + np.arange(len(texts) + 1)
        parts = [ids[offsets[t] : offsets[t + 1]] for t in range(len(texts))]
        out: list[list[tuple[int, int, int, int]]] = [[] for _ in texts]
        if self.short:
            for t in np.nonzero((np.diff(begins) > 0) & (np.diff(begins) < self.min_words))[0].tolist():
                own = tuple(parts[t][:-1].tolist())
                out[t] += [(item_id, 0, len(own), 0) for item_id in self.short.get(own, ())]
        if not len(got) or not self.items:
            return out
        laid: dict[int, set[tuple[int, int, int]]] = defaultdict(set)
        meets: dict[tuple[int, int], set[int]] = defaultdict(set)
        for (t, i), found in self._hits(ids, offsets).items():
            n = len(self.items[i][1])
            starts = self._starts(i, found)
            if self.walks[_class(n)]:
                laid[_class(n)].update((t, s, n) for s in starts)
            elif starts:
                meets[t, i] = starts
        chunks = [(c, rows[lo : lo + 4096]) for c, held in laid.items() for rows in [sorted(held)] for lo in range(0, len(rows), 4096)]
        for c, some in chunks:
            sizes = np.array([n for _, _, n in some])
            windows = np.full((len(some), sizes.max()), -2, np.int64)
            for row, (t, s, n) in zip(windows, some, strict=True):
                own = parts[t][max(0, s) : min(s + n, len(parts[t]) - 1)]
                row[:n] = -1
                row[max(0, -s) : max(0, -s) + len(own)] = own
            for table, key in zip(self.tables[c], bit_samples(windows, sizes, self.walks[c]), strict=True):
                for (t, s, _), k in zip(some, key.tolist(), strict=True):
                    for i in table.get(k, ()):
                        meets[t, i].add(s)
        for (t, i), starts in sorted(meets.items()):
            item_id, own, d, _, _ = self.items[i]
            best = None
            for s in sorted(starts):
                lo = max(0, s - d)
                distance, end = edit_distance_within(own, parts[t][lo : min(s + len(own) + d, len(parts[t]) - 1)].tolist())
                if distance <= d and (best is None or distance < best[0]):
                    best = (distance, s, lo + end)
                if distance == 0:
                    break
            if best:
                distance, s, end = best
                first = max(0, min(s, end - 1))
                out[t].append((item_id, first, end - first, distance))
        return out

    def find(self, text: str) -> list[tuple[int, int, int, int]]:
        return self.find_all(pa.array([text]))[0]


def _blocks(benchmark: DataFrame) -> Iterator[list[tuple[int, str]]]:
    """The benchmark in blocks of bounded size, one at a time on the driver; a larger
    benchmark takes more passes over the documents."""
    rows = benchmark.where("item_id is not null").select(F.col("item_id").cast("long"), whole_text()).distinct().orderBy("item_id", F.lit(2))
    block, size = [], 0
    for item_id, text in rows.toLocalIterator():
        if block and size + len(text) > BLOCK_CHARS:
            yield block
            block, size = [], 0
        block.append((item_id, text))
        size += len(text)
    yield block


def find_leaks(docs: DataFrame, benchmark: DataFrame, max_edits: float = MAX_EDITS, min_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, item_id, first_word, n_words, distance): the best match of each
    benchmark item in each document that holds one.  Where the benchmark takes more than
    one pass, the passes before the last are written."""
    part = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text"))
    out, last = None, None
    for block in _blocks(benchmark):
        leaks = Leaks(block, max_edits, min_words)

        def run(batches: Iterator[pa.RecordBatch], leaks=leaks) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids, rows = batch.column(0).to_pylist(), []
                for lo in range(0, len(batch), 1024):
                    found = leaks.find_all(batch.column(1).slice(lo, 1024))
                    rows += [(ids[lo + i], *m) for i, ms in enumerate(found) for m in ms]
                cols = list(zip(*rows, strict=True)) or [()] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "item_id", "first_word", "n_words", "distance"])

        if last is not None:
            done = written(last)
            out = done if out is None else out.unionAll(done)
        last = part.mapInArrow(run, "doc_id long, item_id long, first_word long, n_words long, distance long")
    return last if out is None else out.unionAll(last)


def keep_clean(docs: DataFrame, benchmark: DataFrame, max_edits: float = MAX_EDITS, min_words: int = MIN_WORDS) -> DataFrame:
    """The rows of docs whose text holds no benchmark item, all columns as they were.
    One map per block of the benchmark; nothing is shuffled."""
    at, own = docs.columns.index("text"), docs
    for k, block in enumerate(_blocks(benchmark)):
        leaks = Leaks(block, max_edits, min_words)

        def run(batches: Iterator[pa.RecordBatch], leaks=leaks) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for lo in range(0, len(batch), 1024):
                    part = batch.slice(lo, 1024)
                    found = leaks.find_all(part.column(at))
                    yield part.filter(pa.array([not f for f in found], pa.bool_()))

        docs = (written(docs) if k else own).mapInArrow(run, own.schema)
    return docs
