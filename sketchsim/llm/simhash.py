"""Near-duplicates by similarity fingerprints and count-filtered inverted indexes.

Fingerprints of 64 bits.  Two that differ in at most `max_bits` bits share at least
8 - max_bits of their eight positional bytes.  The index files a fingerprint under the
bytes of some of four pairs of positions: `max_bits` differing positions touch at most
as many pairs, so every linking pair meets under the pairs left whole.  Within a posting
the shared positional bytes of each pair are tallied, pairs under the guaranteed minimum
fall, and the rest are verified by counting differing bits.  A posting over HOT_ROWS rows
is split by the bytes of further positions, under the same guarantee, and then holds at
most 256**max_bits fingerprints.  (Postings of single bytes would hold a 256th of all
rows and pair them quadratically.)

Documents by the similarity of their shingle sets: see `similar_documents`.

Null text counts as empty.  Texts without words have fingerprint zero.  Repeated
rows and rows with a null id are kept; an empty table gives no rows; other columns,
whatever their names, are ignored or passed on.  Texts are read whole, however long.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, repeat
from math import ceil

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Forest, Scratch, connected_components, contracted, join_named, sent_along, slices, whole_text

HASH_SEED = 42
#: Rows of a posting over which it is split by further byte positions.
HOT_ROWS = 4_096


def fingerprint(text: str, words_per_shingle: int = 3) -> int:
    """Majority bits of the XXH64 of the word shingles, repeats included."""
    words = text.encode("utf-8", "replace").lower().split()
    if not words:
        return 0
    n = words_per_shingle
    if len(words) <= n:
        shingles = [b" ".join(words)]
    else:
        shingles = map(b" ".join, zip(*(words[i:] for i in range(n)), strict=False))
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, shingles, repeat(HASH_SEED)), np.uint64)
    ones = np.zeros(64, np.int64)
    for i in range(0, len(hashes), 32768):
        part = hashes[i : i + 32768].astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, words_per_shingle: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp): fp is the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            fps = np.array([fingerprint(t, words_per_shingle) for t in batch.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    part = docs.select(F.col(id_col).cast("long").alias("doc_id"), whole_text(text_col).alias("text"))
    return part.mapInArrow(run, "doc_id long, fp long")


def _posting_links(fps: np.ndarray, ids: list[int], max_bits: int) -> list[tuple[int, int]]:
    """A spanning forest of the links inside one posting: shared positional bytes are
    tallied for each pair, and pairs with the guaranteed minimum verified in bits."""
    forest, out = Forest(), []
    low = np.uint64(0x0101010101010101)
    for lo in range(0, len(fps), 256):
        x = fps[lo : lo + 256, None] ^ fps[None, lo:]
        spread = x | x >> np.uint64(4)  # the lowest bit of each byte gathers its others
        spread |= spread >> np.uint64(2)
        spread |= spread >> np.uint64(1)
        shared = 8 - np.bitwise_count(spread & low)
        i, j = np.nonzero(shared >= 8 - max_bits)
        ok = (i < j) & (np.bitwise_count(x[i, j]) <= max_bits)
        for a, b in zip((lo + i[ok]).tolist(), (lo + j[ok]).tolist(), strict=True):
            if forest.join(a, b):
                out.append((ids[a], ids[b]))
    return out


def _mask(positions) -> int:
    """The bytes at these positions, as a signed 64-bit mask."""
    mask = sum(0xFF << (8 * p) for p in positions)
    return mask - (1 << 64) if mask >> 63 else mask


def index_masks(max_bits: int) -> list[tuple[int, list[int]]]:
    """(mask of a posting's key, masks that split it where it is hot)."""
    out = []
    for pairs in combinations(range(4), 4 - max_bits):
        own = [p for k in pairs for p in (2 * k, 2 * k + 1)]
        rest = [p for p in range(8) if p not in own]
        out.append((_mask(own), [_mask([*own, *more]) for more in combinations(rest, len(rest) - max_bits)]))
    return out


def link_fingerprints(nodes: DataFrame, max_bits: int = 2) -> DataFrame:
    """Links (a, b) between rows of nodes (fp, rep), fp distinct, enough to connect
    every two fingerprints within `max_bits` differing bits (0 to 3)."""
    if not 0 <= max_bits <= 3:
        raise ValueError("max_bits is 0 to 3: a posting must keep some positions")
    masks = index_masks(max_bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            links = []
            for rows in batch.column(0).to_pylist():
                rows.sort(key=lambda r: (r["rep"], r["fp"]))
                fps = np.array([r["fp"] for r in rows], np.int64).view(np.uint64)
                links += _posting_links(fps, [r["rep"] for r in rows], max_bits)
            cols = list(zip(*links, strict=True)) or [(), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["a", "b"])

    def keyed(mask: Column) -> Column:
        return F.col("fp").bitwiseAND(mask)

    index = nodes.where("rep is not null").select("fp", "rep", F.posexplode(F.array(*[keyed(F.lit(m)) for m, _ in masks])).alias("combo", "bytes"))
    index = index.withColumn("part", F.lit(-1))
    hot = index.groupBy("combo", "bytes").count().where(F.col("count") > HOT_ROWS).select("combo", "bytes", F.lit(True).alias("hot"))
    scratch = Scratch()
    hot = scratch.written(hot)
    if not hot.isEmpty():
        marked = index.join(sent_along(hot), ["combo", "bytes"], "left")
        split = F.array(*[F.array(*[keyed(F.lit(m)) for m in more]) for _, more in masks])
        finer = marked.where("hot").select("combo", "fp", "rep", F.posexplode(split[F.col("combo")]).alias("part", "bytes"))
        index = marked.where("hot is null").drop("hot").unionByName(finer)
    postings = index.groupBy("combo", "part", "bytes").agg(F.collect_list(F.struct("fp", "rep")).alias("rows")).where(F.size("rows") > 1)
    return scratch.last(postings.select("rows").mapInArrow(run, "a long, b long"))


def near_duplicates(docs: DataFrame, max_bits: int = 2, words_per_shingle: int = 3) -> DataFrame:
    """One row per document: doc_id, fingerprint (16 hex digits), component_id.

    Equal fingerprints collapse by a partial aggregate before any candidate search,
    so groups of exact copies cost one row each."""
    scratch = Scratch()
    prints = scratch.written(fingerprints(docs, words_per_shingle))
    nodes = scratch.written(prints.groupBy("fp").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n")))
    comps = scratch.hold(connected_components(scratch.hold(link_fingerprints(nodes, max_bits))))
    named = scratch.written(nodes.join(comps, nodes.rep == comps.node, "left").select("fp", "n", F.coalesce("component", "rep").alias("component_id")))
    return scratch.last(
        join_named(prints, named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
    )


def keep_one(docs: DataFrame, max_bits: int = 2, words_per_shingle: int = 3) -> DataFrame:
    """The rows of docs whose id is the smallest of its component; other columns pass.

    Of rows that repeat an id, one stays.  Rows with a null id all stay."""
    return _without(docs, near_duplicates(docs, max_bits, words_per_shingle))


def _without(docs: DataFrame, decided: DataFrame) -> DataFrame:
    """docs less the rows whose id is no component of decided (doc_id, component_id), one
    row for each id; rows with a null id all stay."""
    scratch, cols = Scratch(), docs.columns
    scratch.hold(decided)
    own = F.max((F.col("doc_id") == F.col("component_id")).cast("int")).alias("own")
    odd = scratch.last(decided.where("doc_id is not null").groupBy("doc_id").agg(own, F.count("*").alias("n")).where("own = 0 or n > 1"))
    once = docs.join(sent_along(odd.where("own = 0").select("doc_id")), "doc_id", "left_anti").select(*cols)
    repeated = odd.where("own = 1").select("doc_id")
    if not repeated.isEmpty():
        row = F.struct(*cols)
        merged = once.join(sent_along(repeated), "doc_id", "left_semi").groupBy("doc_id").agg(F.min_by(row, F.to_json(row)).alias("r")).select("r.*")
        once = once.join(sent_along(repeated), "doc_id", "left_anti").select(*cols).unionByName(merged.select(*cols))
    once._sketchsim_path = odd._sketchsim_path
    return once


# -- near-duplicates by shingle similarity ------------------------------------------------

#: Bytes of a wide fingerprint, and the differing bits over which two documents of an
#: index posting are not compared on their sets.  Sets of Jaccard similarity 0.8 differ in
#: 77 of 512 bits on the mean with a deviation of 8, unrelated ones in 256.
WIDE_BYTES, MAYBE_BITS = 64, 136
#: Texts of at most so many shingles are compared on their sets at once, for a short
#: text's fingerprint says too little.
SHORT_SHINGLES = 32
#: Index entries of a set that go along to its postings for the tally, two bytes each.  Of
#: a set of over some 4,600 shingles they guarantee no shared entry, so its pairs go on.
TALLIED = 512
#: Rows of a posting that are compared in one task, and shingles of a block of documents
#: that are compared whole (4 MB of hashes).
BLOCK_ROWS, BLOCK_SHINGLES = 16_384, 500_000
#: The most frequent shingles that the order of the index puts last, how often one is seen
#: among CHUNK_SHINGLES in a row to be counted, and contents a task knows as filed.
FREQUENT, LEAST_SEEN, CHUNK_SHINGLES, KNOWN = 50_000, 4, 1_000_000, 500_000


def shingle_hashes(text: str, words_per_shingle: int = 5) -> np.ndarray:
    """Sorted different XXH64 values of the word shingles (whole sequence if shorter)."""
    words = text.encode("utf-8", "replace").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    n = words_per_shingle
    shingles = [b" ".join(words)] if len(words) <= n else map(b" ".join, zip(*(words[i:] for i in range(n)), strict=False))
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, shingles, repeat(HASH_SEED)), np.uint64))


def wide_fingerprint(hashes: np.ndarray) -> bytes:
    """Majority bits of WIDE_BYTES bytes drawn from each hash."""
    total = np.zeros(8 * WIDE_BYTES, np.int64)
    with np.errstate(over="ignore"):
        for lo in range(0, len(hashes), 255):  # so that counts fit a byte
            x = hashes[lo : lo + 255, None] + np.arange(1, WIDE_BYTES // 8 + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
            x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            x ^= x >> np.uint64(31)
            bits = np.unpackbits(x.astype("<u8").view(np.uint8), axis=1, bitorder="little")
            total += np.add.reduce(bits, axis=0, dtype=np.uint8)
    return np.packbits(total * 2 > len(hashes), bitorder="little").tobytes()


def _content(hashes: np.ndarray) -> tuple[int, int]:
    """Two independent signed hashes of a set: the second tells sets apart that share the first."""
    data = hashes.tobytes()
    return tuple(x - (1 << 64) if x >> 63 else x for x in (xxhash.xxh64_intdigest(data, 1), xxhash.xxh64_intdigest(data, 2)))


class ShingleOrder:
    """One order of all shingles: by hash, but the frequent ones last and rarest first.
    Which shingles count as frequent changes the work, never the pairs found."""

    def __init__(self, frequent: list[int]) -> None:
        """frequent: most frequent first."""
        keys = np.array(frequent, np.int64).view(np.uint64)
        self.rank = np.argsort(keys)
        self.keys = keys[self.rank]

    def prefix(self, hashes: np.ndarray, similarity: float) -> np.ndarray:
        """The first shingles of a set, so many that each set of the given Jaccard
        similarity has one of them among its own first: both hold ceil(similarity * n)
        shared ones."""
        most = len(hashes) - ceil(similarity * len(hashes) - 1e-9) + 1
        if not len(self.keys) or not len(hashes):
            return hashes[:most]
        at = np.minimum(np.searchsorted(self.keys, hashes), len(self.keys) - 1)
        often = self.keys[at] == hashes
        rare = hashes[~often]
        if len(rare) >= most:
            return rare[:most]
        late = hashes[often][np.argsort(-self.rank[at[often]], kind="stable")]
        return np.concatenate([rare, late[: most - len(rare)]])


def entry_codes(entries: np.ndarray) -> bytes:
    """Two bytes of each of the first index entries of a set, sorted."""
    return np.sort(entries[:TALLIED].astype("<u2")).tobytes()


def least_shared(n: np.ndarray, other: np.ndarray, tallied: np.ndarray, other_tallied: np.ndarray, similarity: float) -> np.ndarray:
    """How many of their first (tallied) index entries two sets of n and other shingles
    share at least, if they reach the similarity.  Of what both hold, only entries after
    the end of the one that ends first in the index's order are missed."""
    both = similarity * (n + other) / (1 + similarity)
    return both - np.maximum(n - tallied, other - other_tallied) - 1e-6


def _numbered(codes: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Codes in a row for each set, sorted in it, told apart where a set repeats one: sets
    then share as many as the lesser count of each code, never fewer than entries."""
    first = np.r_[True, codes[1:] != codes[:-1]]
    first[np.cumsum(size)[:-1]] = True
    at = np.arange(len(codes))
    return codes.astype(np.int64) + ((at - np.maximum.accumulate(np.where(first, at, 0))) << 16)


def _shared(codes: np.ndarray, ends: np.ndarray, size: np.ndarray, mark: np.ndarray, i: int) -> np.ndarray:
    """How many codes each set shares with set i; sets lie in a row in codes, none empty."""
    mine = codes[ends[i] - size[i] : ends[i]]
    mark[mine] = True
    out = np.add.reduceat(mark[codes], ends - size, dtype=np.int64)
    mark[mine] = False
    return out


def _forest(count: int, near) -> list[tuple[int, int]]:
    """Pairs (i, j) that connect what `near(i, others)` links: a row leaves the search only
    by a link, so no component is cut, and linked rows are not compared again."""
    free, out = np.ones(count, bool), []
    for start in range(count):
        if not free[start]:
            continue
        free[start], queue = False, [start]
        while queue:
            other = np.nonzero(free)[0]
            if not len(other):
                return out
            i = queue.pop()
            hit = other[near(i, other)]
            out += [(i, j) for j in hit.tolist()]
            free[hit] = False
            queue += hit.tolist()
    return out


def _maybe(batches: Iterator[pa.RecordBatch], similarity: float) -> Iterator[pa.RecordBatch]:
    """From rows (x) of postings, a forest of the pairs that may be similar.  The index
    entries that each pair shares are tallied, and pairs under the guaranteed minimum fall;
    the rest must agree in the bits of the wide fingerprints, short texts in their sets."""
    for batch in batches:
        out: list[tuple[int, int]] = []
        for xs in batch.column(0):  # one at a time
            rows = sorted({r["h"]: r for r in xs.as_py()}.values(), key=lambda r: r["h"])
            words = np.frombuffer(b"".join(r["fp"] for r in rows), np.uint64).reshape(len(rows), WIDE_BYTES // 8)
            n = np.array([r["n"] for r in rows])
            tallied = np.array([len(r["t"]) // 2 for r in rows])
            entries, last = _numbered(np.frombuffer(b"".join(r["t"] for r in rows), "<u2"), tallied), np.cumsum(tallied)
            kinds, entries = np.unique(entries, return_inverse=True)
            seen = np.zeros(len(kinds), bool)
            small = np.nonzero([r["s"] is not None for r in rows])[0]
            place = np.full(len(rows), -1)
            place[small] = np.arange(len(small))
            if len(small):
                values, codes = np.unique(np.frombuffer(b"".join(rows[k]["s"] for k in small), np.uint64), return_inverse=True)
                size, mark = n[small], np.zeros(len(values), bool)
                ends = np.cumsum(size)

            def near(i: int, other: np.ndarray) -> np.ndarray:
                least, most = np.minimum(n[other], n[i]), np.maximum(n[other], n[i])
                ok = least >= similarity * most - 1e-9
                ok &= _shared(entries, last, tallied, seen, i)[other] >= least_shared(n[other], n[i], tallied[other], tallied[i], similarity)
                some = np.nonzero(ok)[0]
                ok[some] = np.bitwise_count(words[other[some]] ^ words[i]).sum(axis=1, dtype=np.int64) <= MAYBE_BITS
                if place[i] >= 0:  # pairs with a short text have both sets at hand
                    both = np.zeros(len(rows), np.int64)
                    both[small] = _shared(codes, ends, size, mark, place[i])
                    whole = (place[other] >= 0) & (least <= SHORT_SHINGLES)
                    ok = np.where(whole, both[other] >= similarity * (n[other] + n[i] - both[other]), ok)
                return ok

            out += [(rows[i]["h"], rows[j]["h"]) for i, j in _forest(len(rows), near)]
        cols = list(zip(*out, strict=True)) or [(), ()]
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["a", "b"])


def _similar(batches: Iterator[pa.RecordBatch], similarity: float) -> Iterator[pa.RecordBatch]:
    """From rows (x) of blocks, a forest of the pairs whose sets reach the similarity."""
    for batch in batches:
        out: list[tuple[int, int]] = []
        for xs in batch.column(0):  # one at a time
            rows = sorted({(r["rep"], r["s"]) for r in xs.as_py()})
            ids, size = [r[0] for r in rows], np.array([len(r[1]) // 8 for r in rows])
            if len(ids) < 2:
                continue
            values, codes = np.unique(np.frombuffer(b"".join(r[1] for r in rows), np.uint64), return_inverse=True)
            ends, mark = np.cumsum(size), np.zeros(len(values), bool)

            def near(i: int, other: np.ndarray) -> np.ndarray:
                both = _shared(codes, ends, size, mark, i)[other]
                return both >= similarity * (size[other] + size[i] - both) - 1e-9

            out += [(ids[i], ids[j]) for i, j in _forest(len(ids), near)]
        cols = list(zip(*out, strict=True)) or [(), ()]
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["a", "b"])


def _in_blocks(filed: DataFrame, sized: DataFrame, row: Column, by: str) -> DataFrame:
    """filed (key, ...) joined with sized (key, blocks): rows (key, i, j, row).  Rows of a
    key are dealt to its blocks by the hash of `by`, and each two blocks meet."""
    dealt = F.pmod(F.xxhash64(by), F.col("blocks")).cast("int").alias("k")
    other = F.explode(F.sequence(F.lit(0), F.col("blocks").cast("int") - 1)).alias("o")
    placed = filed.join(sized, "key").select("key", row.alias("row"), dealt, other)
    return placed.select("key", F.least("k", "o").alias("i"), F.greatest("k", "o").alias("j"), "row")


def similar_documents(docs: DataFrame, similarity: float = 0.8, words_per_shingle: int = 5) -> DataFrame:
    """(doc_id, component_id) for documents linked by a Jaccard similarity of their word
    shingles of at least `similarity` (0.8 or more).  Rows with a null id are left out.

    Fingerprints of some bits guarantee no shared byte at this similarity, so the index is
    laid over the shingles themselves: two similar sets have a shingle in common among the
    first fifth of each, in one order of all shingles.  Of documents that meet in a posting
    the shared index entries are tallied, and pairs under the minimum that the similarity
    guarantees for their sizes fall (`least_shared`); the rest are filtered by wide
    fingerprints (by their sets, where short); groups that hang together so are compared
    whole on their sets, and every link is verified.

    Documents of one shingle set collapse first.  Index rows hold a shingle, a content hash
    and the size of the set, and one row a set its entries for the tally; shingles of one
    holder fall in a partial aggregate.  Sets with none of a fitting size beside them leave
    a posting.  Equal postings are compared once, and postings and groups over a bound in
    blocks."""
    if not 0.8 <= similarity <= 1:
        raise ValueError("the fingerprint's limits are laid for a similarity of 0.8 or more")
    scratch, longest = Scratch(), int(SHORT_SHINGLES / similarity + 1e-9)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), whole_text().alias("text")).where("doc_id is not null")

    def sets(col: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
        for at, text in enumerate(col):
            yield at, shingle_hashes(text.as_py(), words_per_shingle)

    def often(held: list[np.ndarray]) -> pa.RecordBatch:
        values, counts = np.unique(np.concatenate(held), return_counts=True)
        values, counts = values[counts >= LEAST_SEEN], counts[counts >= LEAST_SEEN]
        none = pa.nulls(len(values))
        cols = [none.cast(pa.int64()), pa.array(values.view(np.int64)), pa.array(counts, pa.int64()), none.cast(pa.int32()), none.cast(pa.binary()), none.cast(pa.binary())]
        return pa.RecordBatch.from_arrays(cols, names=["doc_id", "h", "c", "n", "fp", "s"])

    def seen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A row for each document; those without an id are counts of frequent shingles."""
        held, size = [], 0
        for part in slices(batches):
            rows = []
            for _, x in sets(part.column(1)):
                rows.append((*_content(x), len(x), wide_fingerprint(x), x.tobytes() if len(x) <= longest else None))
                held.append(x)
                size += len(x)
                if size >= CHUNK_SHINGLES:
                    yield often(held)
                    held, size = [], 0
            h, c, n, fp, s = zip(*rows, strict=True)
            cols = [part.column(0), pa.array(h, pa.int64()), pa.array(c, pa.int64()), pa.array(n, pa.int32()), pa.array(fp, pa.binary()), pa.array(s, pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "h", "c", "n", "fp", "s"])
        if held:
            yield often(held)

    own = scratch.written(texts.mapInArrow(seen, "doc_id long, h long, c long, n int, fp binary, s binary"))
    counted = own.where("doc_id is null").groupBy("h").agg(F.sum("c").alias("c"))
    order = ShingleOrder([r[0] for r in counted.orderBy(F.desc("c"), "h").limit(FREQUENT).select("h").collect()])
    own = own.where("doc_id is not null")
    nodes = scratch.written(
        own.groupBy("h").agg(F.min("doc_id").alias("rep"), F.count("*").alias("rows"), F.min("c").alias("c"), F.min("n").alias("n"), F.first("fp").alias("fp"), F.first("s").alias("s"))
    )

    def prefixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Index rows; those without a key hold what is tallied of a set."""
        known: set[int] = set()
        for part in slices(batches):
            keys, owner, sizes = [], [], []
            for _, x in sets(part.column(1)):
                h = _content(x)[0]
                if h in known or not len(x):
                    continue
                if len(known) >= KNOWN:
                    known.clear()
                known.add(h)
                keys.append(order.prefix(x, similarity))
                owner.append(h)
                sizes.append(len(x))
            if keys:
                flat = pa.array(np.concatenate(keys).view(np.int64))
                h, n = (np.repeat(np.array(x, kind), [len(k) for k in keys]) for x, kind in ((owner, np.int64), (sizes, np.int32)))
                yield pa.RecordBatch.from_arrays([flat, pa.array(h), pa.array(n), pa.nulls(len(flat), pa.binary())], names=["key", "h", "n", "t"])
                cols = [pa.nulls(len(keys), pa.int64()), pa.array(owner, pa.int64()), pa.array(sizes, pa.int32()), pa.array([entry_codes(k) for k in keys], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=["key", "h", "n", "t"])

    index = scratch.written(texts.mapInArrow(prefixes, "key long, h long, n int, t binary"))
    filed = index.where("key is not null").select("key", "h", "n")
    held = filed.groupBy("key").agg(F.count("*").alias("n"), F.min("h").alias("lo"), F.max("h").alias("hi")).where("lo <> hi")
    sized = scratch.written(held.select("key", F.ceil(F.col("n") / BLOCK_ROWS).alias("blocks")))
    met = _in_blocks(filed, sized, F.struct("n", "h"), "h").groupBy("key", "i", "j").agg(F.sort_array(F.collect_set("row")).alias("x"))

    def fits(row: Column, at: Column) -> Column:
        """A set has one beside it, by size, that is not too small or too large to be similar."""
        below, above = F.get("x", at - 1)["n"] >= similarity * row["n"] - 1e-9, row["n"] >= similarity * F.get("x", at + 1)["n"] - 1e-9
        return F.coalesce(below, F.lit(False)) | F.coalesce(above, F.lit(False))

    met = met.select(F.transform(F.filter("x", fits), lambda row: row["h"]).alias("hs")).where(F.size("hs") > 1)
    # many shingles have the same holders; one posting of them is enough
    postings = scratch.written(met.select("hs").distinct().select(F.xxhash64("hs").alias("pid"), F.explode("hs").alias("h")))
    row = F.struct("h", "n", "fp", "s", "t")
    entries = index.where("key is null").groupBy("h").agg(F.first("t").alias("t"))
    joined = postings.join(nodes.select("h", "n", "fp", "s"), "h").join(entries, "h").groupBy("pid").agg(F.collect_list(row).alias("x"))
    maybe = joined.select("x").mapInArrow(lambda b: contracted(_maybe(b, similarity)), "a long, b long")
    groups = scratch.hold(connected_components(maybe, stars=True))

    wanted = groups.join(nodes.select("h", "rep", "n"), groups.node == F.col("h")).select(F.col("rep").alias("doc_id"), "h", F.col("component").alias("key"), "n")
    wanted = scratch.written(wanted)

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            got = [(k, r, x.tobytes()) for (_, x), k, r, h in zip(sets(part.column(0)), *(part.column(c).to_pylist() for c in (1, 2, 3)), strict=True) if _content(x)[0] == h]
            cols = list(zip(*got, strict=True)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["key", "rep", "s"])

    members = texts.join(sent_along(wanted.select("doc_id", "h", "key")), "doc_id").select("text", "key", "doc_id", "h")
    blocks = wanted.groupBy("key").agg(F.ceil(F.sum(F.col("n") + F.lit(1)) / BLOCK_SHINGLES).alias("blocks"))
    compared = _in_blocks(members.mapInArrow(whole, "key long, rep long, s binary"), sent_along(scratch.written(blocks)), F.struct("rep", "s"), "rep")
    found = compared.groupBy("key", "i", "j").agg(F.collect_list("row").alias("x")).select("x")
    comps = scratch.hold(connected_components(found.mapInArrow(lambda b: contracted(_similar(b, similarity)), "a long, b long"), stars=True))
    named = nodes.join(comps, nodes.rep == comps.node, "left").select("h", F.col("rows").alias("n"), F.col("c").alias("first"), F.coalesce("component", "rep").alias("component"))
    # a set that shares its content hash with another's is no copy of it
    same = F.when(F.col("c") == F.col("first"), F.col("component")).otherwise(F.col("doc_id"))
    return scratch.last(join_named(own.select("doc_id", "h", "c"), scratch.written(named), "h").select("doc_id", same.alias("component_id")))


def keep_one_similar(docs: DataFrame, similarity: float = 0.8, words_per_shingle: int = 5) -> DataFrame:
    """The rows of docs whose id is the smallest of its group of similar documents, as
    in `keep_one`."""
    return _without(docs, similar_documents(docs, similarity, words_per_shingle))
