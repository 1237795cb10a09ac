"""N-gram Jaccard join with prefix trees.

A document's set holds the 64-bit fingerprints of its distinct 4-word shingles, in the order of their
values, which is one order for all documents. Two documents link when their Jaccard similarity reaches
the threshold. All links between different sets count, all-pairs lists are never made, and what is
shipped follows what documents really share:

1. one scan writes a record per document: set size, 128-bit set fingerprint, min-wise band keys, part
   keys and a bit signature,
2. equal sets become one representative,
3. representatives with a common band key are joined in blocks (most links, cheap, not complete),
4. representatives of different components with a common part key are the pairs that are left. Linked sets
   differ in few shingles, d at most for sets of their sizes; the space of fingerprints is cut in more than
   d parts, so at least one part holds the same shingles on both sides: no link can be missing. A part key
   is the hash of all shingles of a part, so sharing a passage does not make two documents meet,
5. a bit signature of four to eight bits per shingle proves most of those pairs too different (each bit that
   only one side has is a shingle that only one side has), and the others are joined in blocks again.

A block join builds a radix trie over its ordered sets. A probe walks the trie once, counts overlap
per edge - shared by all sets below it - and leaves a subtree when even a full match of the remaining
lengths could not reach the threshold. Blocks hold about ``block_rows`` sets; larger groups are
spread over blocks with a common pivot, and over all pairs of blocks where every pair counts.

Defined results: null and empty texts have an empty set and link with nothing; a text of fewer words
is one shingle of all its words; repeated rows have equal sets and so one component; rows that share
an id but not a text are one document with the links of all of them; null ids are
kept as rows of their own with component null; an empty table gives an empty table; other columns
are not read.
"""

from __future__ import annotations

import bisect
import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop, give_back, small_side, text_slices, unpacked, whole_rows
from .components import components

# ---------------------------------------------------------------- sets of shingles

_SPACES = np.zeros(256, bool)
_SPACES[[9, 10, 11, 12, 13, 32]] = True
_FOLD = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_STEP, _MIX1, _MIX2 = 0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB
_BACK = pow(_STEP, -1, 1 << 64)
_powers: list[np.ndarray] = []
#: Bytes hashed at once, and characters of texts whose sets are made at once: a word of 64 bits for each byte, a few times.
_PIECE, _CHARS = 1 << 20, 1 << 19


def _mixed(h: np.ndarray) -> np.ndarray:
    """Bijective scrambling of 64-bit words."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(_MIX1)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(_MIX2)
    return h ^ (h >> np.uint64(31))


def _up_down(n: int) -> list[np.ndarray]:
    """Powers of the step and of its inverse; kept for pieces of usual length, made anew for a longer word."""
    make = lambda size: [np.cumprod(np.concatenate([[np.uint64(1)], np.full(size, x, np.uint64)]), dtype=np.uint64) for x in (_STEP, _BACK)]
    if not _powers:
        _powers[:] = make(_PIECE + 64)
    return _powers if n < len(_powers[0]) else make(n)


def _word_hashes(c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and hashes of the words of bytes that end in white space."""
    edge = np.diff(np.concatenate([[True], _SPACES[c]]).astype(np.int8))
    begin, end = np.flatnonzero(edge < 0), np.flatnonzero(edge > 0)
    up, down = _up_down(len(c))
    total = np.concatenate([[np.uint64(0)], np.cumsum((c.astype(np.uint64) + np.uint64(1)) * up[: len(c)], dtype=np.uint64)])
    return begin, _mixed((total[end] - total[begin]) * down[begin] + (end - begin).astype(np.uint64))


def _pieces(c: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Parts of about ``most`` bytes, each up to a white space; a word is never cut."""
    at = 0
    while at < len(c):
        stop = min(len(c), at + most)
        while stop < len(c) and not _SPACES[c[stop - 1]]:
            ahead = _SPACES[c[stop : stop + most]]
            stop += int(ahead.argmax()) + 1 if ahead.any() else len(ahead)
        yield at, stop
        at = stop


def shingle_sets(texts: list[str | None], words: int, piece: int = _PIECE) -> list[np.ndarray]:
    """The sorted fingerprints of each text's set. Words are hashed in pieces of the bytes, so a very long text takes its words' hashes beside it and no more."""
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    joined = (b" ".join(raw) + b" ").translate(_FOLD)
    stops = np.cumsum([len(r) + 1 for r in raw])
    c = np.frombuffer(joined, np.uint8)
    got = [(at + begin, h) for at, stop in _pieces(c, piece) for begin, h in [_word_hashes(c[at:stop])]]
    begin, w = (np.concatenate(x) for x in zip(*got, strict=True))
    n = len(w) - words + 1
    if n > 0:
        h = w[:n].copy()
        for k in range(1, words):
            h = _mixed(h) + w[k : k + n]
        h = _mixed(h)
    cuts = np.concatenate([[0], np.searchsorted(begin, stops)]).tolist()
    out = []
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        if b - a >= words:
            out.append(np.unique(h[a : b - words + 1]))
        elif b > a:
            s = np.full(1, b - a, np.uint64)
            for k in range(a, b):
                s = _mixed(s) + w[k : k + 1]
            out.append(_mixed(s ^ np.uint64(_STEP)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


# ---------------------------------------------------------------- bit signatures


def bit_signature(s: np.ndarray) -> bytes:
    """A power of two of bits, at least four per member and 64; bit i is set if a member's leading bits are i."""
    m = max(6, int(4 * len(s) - 1).bit_length())
    bits = np.zeros(1 << m, bool)
    bits[(s >> np.uint64(64 - m)).astype(np.int64)] = True
    return np.packbits(bits).tobytes()


def may_link(i: int, others: np.ndarray, sizes: np.ndarray, bits: np.ndarray, percent: int) -> np.ndarray:
    """Those of ``others`` whose overlap with set i is not proven too small. bits: one row of 64-bit words a set."""
    mine, theirs = bits[i], bits[others]
    top = np.minimum(sizes[i] - np.bitwise_count(mine & ~theirs).sum(axis=1), sizes[others] - np.bitwise_count(theirs & ~mine).sum(axis=1))
    return others[(100 + percent) * top >= percent * (sizes[i] + sizes[others])]


def same_width(signatures: list[bytes]) -> np.ndarray:
    """The signatures folded to the shortest one's width."""
    least = min(len(b) for b in signatures)
    rows = []
    for b in signatures:
        x = np.frombuffer(b, np.uint8)
        if len(b) > least:
            x = np.packbits(np.unpackbits(x).reshape(least * 8, -1).any(axis=1))
        rows.append(x)
    return np.stack(rows).view(np.uint64)


# ---------------------------------------------------------------- parts


def most_empty(balls: int, bins: int, chance: float = 1e-3) -> int:
    """A number of empty bins that is exceeded with at most about this chance when balls fall into bins at random."""
    if bins > 48:
        mean = bins * (1 - 1 / bins) ** balls
        return min(bins - 1, int(mean + 3.3 * math.sqrt(mean)) + 1)
    full = np.zeros(bins + 1)  # chance of so many bins with a ball
    full[0] = 1.0
    for _ in range(balls):
        full[1:] = full[1:] * np.arange(1, bins + 1) / bins + full[:-1] * np.arange(bins, 0, -1) / bins
        full[0] = 0.0
    tail = np.cumsum(full)  # at most j bins with a ball: at least bins - j empty
    return bins - 1 - int(np.searchsorted(tail, chance, "right")) if tail[0] <= chance else bins - 1


class Partition:
    """Part keys: linked sets that are not equal have one in common.

    Sizes are put in classes. Of a linked pair the smaller set, of size a in a class up to u, and the larger differ
    in at most d = u (100 - percent) / percent shingles. The fingerprints' range is cut in d + 1 + e equal parts for
    that class, so 1 + e parts at least are the same in both. Empty parts say nothing and give no key as long as a
    set has no more than e of them; the few sets with more give their keys too. A set has the keys of its own
    class and, if it may be the larger partner there, of the class below.
    """

    def __init__(self, percent: int) -> None:
        self.percent, self.lows, self.counts = percent, [1], []

    def _class(self, c: int) -> tuple[int, int, int]:
        """Least size, parts and allowed empty parts of a class; no parts if no two different sets can link."""
        while len(self.counts) <= c:
            low = self.lows[len(self.counts)]
            after = max(low + 1, -(-low * 10_000 // self.percent**2))
            self.lows.append(after)
            d = (after - 1) * (100 - self.percent) // self.percent
            e = 0
            while d and most_empty(low, d + 1 + e) > e and d + 1 + e < 2 * d + 4:
                e += max(1, (most_empty(low, d + 1 + e) - e) // 2)
            self.counts.append((d + 1 + e if d else 0, e))
        return self.lows[c], *self.counts[c]

    def keys(self, s: np.ndarray) -> np.ndarray:
        """The part keys of a sorted set, as signed 64-bit integers."""
        n = len(s)
        if not n:
            return np.zeros(0, np.int64)
        while self.lows[-1] <= n:
            self._class(len(self.counts))
        c = bisect.bisect_right(self.lows, n) - 1
        out, mixed = [], _mixed(s ^ np.uint64(_MIX2))
        for home in (c, c - 1):
            if home < 0 or (home < c and self.percent * n > 100 * (self.lows[c] - 1)):
                continue
            _, parts, spare = self._class(home)
            if not parts:
                continue
            at = ((s >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)
            first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
            salt = np.uint64(home + 1) << np.uint64(40)
            out.append(_mixed(np.add.reduceat(mixed, first) ^ _mixed(at[first] + salt)))
            if parts - len(first) > spare:
                empty = np.setdiff1d(np.arange(parts, dtype=np.uint64), at[first])
                out.append(_mixed(_mixed(empty + salt) + np.uint64(1)))
        return np.concatenate(out).view(np.int64) if out else np.zeros(0, np.int64)


# ---------------------------------------------------------------- the trie


def needed(a: int, b: int, percent: int) -> int:
    """Least overlap of sets of these sizes that makes a link."""
    return -(-percent * (a + b) // (100 + percent))


class SetTrie:
    """Radix trie over ordered sets of integers."""

    def __init__(self, sets: list[np.ndarray]) -> None:
        self.order = sorted(range(len(sets)), key=lambda i: sets[i].astype(">u4").tobytes())
        self.paths = [sets[i] for i in self.order]
        sizes = [len(p) for p in self.paths]
        # A node: depth above, depth below, first and last leaf, least and largest size below, children.
        self.nodes: list[tuple[int, int, int, int, int, int, list[int]]] = []
        todo = [(0, len(sets), 0, -1)] if sets else []
        while todo:
            lo, hi, top, parent = todo.pop()
            a, b = self.paths[lo], self.paths[hi - 1]
            k = min(len(a), len(b))
            differ = a[top:k] != b[top:k]
            low = top + int(differ.argmax()) if differ.any() else k
            at = len(self.nodes)
            self.nodes.append((top, low, lo, hi, min(sizes[lo:hi]), max(sizes[lo:hi]), []))
            if parent >= 0:
                self.nodes[parent][6].append(at)
            i = lo
            while i < hi and sizes[i] == low:
                i += 1
            while i < hi:
                x, j = self.paths[i][low], i + 1
                while j < hi and self.paths[j][low] == x:
                    j += 1
                todo.append((i, j, low, at))
                i = j

    def matches(self, q: np.ndarray, universe: int, percent: int) -> list[int]:
        """Numbers of the sets that link with q; subtrees are left by remaining-length bounds."""
        inside = np.zeros(universe, bool)
        inside[q] = True
        size, found, todo = len(q), [], [(0, 0)]
        while todo:
            at, overlap = todo.pop()
            top, low, lo, hi, least, largest, children = self.nodes[at]
            if 100 * size < percent * least or 100 * largest < percent * size:
                continue
            path = self.paths[lo]
            if low > top:
                overlap += int(np.count_nonzero(inside[path[top:low]]))
            rest = size - int(np.searchsorted(q, path[low - 1], "right")) if low else size
            if overlap + min(largest - low, rest) < needed(size, max(least, -(-percent * size // 100)), percent):
                continue
            for i in range(lo, hi):
                if len(self.paths[i]) != low:
                    break
                if overlap >= needed(size, low, percent):
                    found.append(self.order[i])
            todo += [(c, overlap) for c in children]
        return found


def block_links(ids: list[int], sets: list[np.ndarray], known: list[int], percent: int) -> list[tuple[int, int]]:
    """Links that join the sets of a block; ``known`` names the component each is already in."""
    parent = {}

    def root(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    flat = np.unique(np.concatenate(sets))
    dense = [np.searchsorted(flat, s).astype(np.uint32) for s in sets]
    trie, links, left = SetTrie(dense), [], len(set(known))
    for i in range(len(ids)):
        if left == 1:
            break
        for j in trie.matches(dense[i], len(flat), percent):
            a, b = root(known[i]), root(known[j])
            if a != b:
                parent[max(a, b)] = min(a, b)
                links.append((ids[i], ids[j]))
                left -= 1
    return links


# ---------------------------------------------------------------- Spark

def signatures(docs: DataFrame, words: int, percent: int, bands: int) -> DataFrame:
    """__id, __t -> id, n, h1, h2, bands and parts (arrays of bigint), bits."""
    schema = pa.schema([("id", pa.int64()), ("n", pa.int64()), ("h1", pa.int64()), ("h2", pa.int64()), ("bands", pa.list_(pa.int64())), ("parts", pa.list_(pa.int64())), ("bits", pa.binary())])
    none = np.uint64(0xFFFFFFFFFFFFFFFF)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split, cells = Partition(percent), np.uint64(2 * bands)
        for batch in batches:
            for a, b in text_slices(batch, 1, _CHARS):
                rows = {f.name: [] for f in schema}
                for s in shingle_sets(batch.column(1).slice(a, b - a).to_pylist(), words):
                    n = len(s)
                    rows["n"].append(n)
                    rows["h1"].append(int(np.add.reduce(_mixed(s)).view(np.int64)) if n else 0)
                    rows["h2"].append(int(np.bitwise_xor.reduce(_mixed(s + np.uint64(_STEP))).view(np.int64)) if n else 0)
                    rows["parts"].append(split.keys(s))
                    rows["bits"].append(bit_signature(s))
                    if n > words:
                        again = _mixed(s ^ np.uint64(_MIX1))
                        least = np.full(2 * bands, none)
                        np.minimum.at(least, (s % cells).astype(np.int64), again)
                        pair = _mixed(_mixed(least[0::2]) + least[1::2] + np.arange(bands, dtype=np.uint64))
                        rows["bands"].append(pair.view(np.int64))
                    else:
                        rows["bands"].append(np.zeros(0, np.int64))
                rows["id"] = batch.column(0).slice(a, b - a)
                yield pa.RecordBatch.from_pydict(rows, schema)
        give_back()

    return docs.select("__id", "__t").mapInArrow(sign, "id bigint, n bigint, h1 bigint, h2 bigint, bands array<bigint>, parts array<bigint>, bits binary")


def _join_blocks(docs: DataFrame, members: DataFrame, words: int, percent: int, broadcast_ids: int) -> DataFrame:
    """members key, block, id, comp -> links a, b, as a cut table. Ships each member's set to its block."""
    key = "key bigint, block bigint, id bigint, comp bigint"
    fields = [("key", pa.int64()), ("block", pa.int64()), ("id", pa.int64()), ("comp", pa.int64())]

    def attach(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_slices(batch, 1, _CHARS):
                part = batch.slice(a, b - a)
                sets = [s.astype("<u8").tobytes() for s in shingle_sets(part.column(1).to_pylist(), words)]
                lists = part.column(2)
                at = pa.array(np.repeat(np.arange(b - a), np.diff(lists.offsets.to_numpy())))
                flat = lists.flatten()
                yield pa.RecordBatch.from_arrays([flat.field("key"), flat.field("block"), part.column(0).take(at), flat.field("comp"), pa.array(sets, pa.binary()).take(at)], schema=pa.schema([*fields, ("set", pa.binary())]))
        give_back()

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _runs(batches):
            rows = list(dict.fromkeys(rows))  # an id with two texts has two sets
            if len(rows) > 1:
                links = block_links([r[0] for r in rows], [np.frombuffer(r[2], "<u8") for r in rows], [r[1] for r in rows], percent)
                if links:
                    yield pa.RecordBatch.from_pydict({"a": [x for x, _ in links], "b": [y for _, y in links]}, pa.schema([("a", pa.int64()), ("b", pa.int64())]))
        give_back()

    of_doc = cut(members.groupBy("id").agg(F.collect_list(F.struct("key", "block", "comp")).alias("at")), "members")
    n, here = of_doc.count(), F.col("__id") == F.col("id")
    if n <= broadcast_ids // 8:  # some hundred bytes a row
        with_text = docs.join(F.broadcast(of_doc), here)
    else:  # only the texts of members are shuffled, as long as their ids are few enough to be broadcast
        some = docs.join(F.broadcast(of_doc.select(F.col("id").alias("__member"))), F.col("__id") == F.col("__member"), "left_semi") if n <= broadcast_ids else docs
        with_text = some.join(of_doc.hint("shuffle_hash"), here)
    with_text = with_text.select("__id", "__t", "at")
    sets = with_text.mapInArrow(attach, key + ", set binary")
    links = cut(sets.repartition("key", "block").sortWithinPartitions("key", "block").mapInArrow(join, "a bigint, b bigint"), "linked")
    drop(of_doc)
    return links


def _prune(meeting: DataFrame, percent: int) -> DataFrame:
    """meeting key, block, id, comp, n, bits -> pairs a, b of different components that may link."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _runs(batches):
            rows = sorted(set(rows), key=lambda r: (r[2], r[0]))
            ids, comps, sizes = (np.array([r[k] for r in rows], np.int64) for k in (0, 1, 2))
            bits, a, b = same_width([r[3] for r in rows]), [], []
            for i in range(len(rows) - 1):
                stop = int(np.searchsorted(sizes, 100 * sizes[i] // percent, "right"))
                others = np.arange(i + 1, stop)
                for j in may_link(i, others[comps[others] != comps[i]], sizes, bits, percent).tolist():
                    a.append(int(min(ids[i], ids[j])))
                    b.append(int(max(ids[i], ids[j])))
            if a:
                yield pa.RecordBatch.from_pydict({"a": a, "b": b}, schema)
        give_back()

    return meeting.select("key", "block", "id", "comp", "n", "bits").repartition("key", "block").sortWithinPartitions("key", "block").mapInArrow(run, "a bigint, b bigint")


def _runs(batches: Iterable[pa.RecordBatch]) -> Iterator[list[tuple]]:
    """The rows of one (key, block) after another, without these two columns, of sorted batches."""
    last, rows = None, []
    for batch in batches:
        for key, block, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if (key, block) != last:
                if rows:
                    yield rows
                last, rows = (key, block), []
            rows.append(tuple(row))
    if rows:
        yield rows


def jaccard_components(
    docs: DataFrame, words: int = 5, percent: int = 80, bands: int = 8, block_rows: int = 512, prune_rows: int = 4096, broadcast_keys: int = 1_000_000, broadcast_ids: int = 1_000_000, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id."""
    spark = docs.sparkSession
    d = docs.select(F.col(id_col).cast("bigint").alias("__id"), F.col(text_col).cast("string").alias("__t"))
    signs = cut(signatures(d, words, percent, bands), "signatures")

    equal = signs.where("n > 0 and id is not null").groupBy("n", "h1", "h2").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies")).where("copies > 1").drop("copies")
    equal = cut(equal, "equal")
    of_set = [F.col("n") == F.col("n_"), F.col("h1") == F.col("h1_"), F.col("h2") == F.col("h2_")]
    named = signs.join(small_side(equal.select(F.col("n").alias("n_"), F.col("h1").alias("h1_"), F.col("h2").alias("h2_"), "rep")), of_set, "left")
    heads = cut(named.select("id", "n", F.when(F.col("id").isNotNull(), F.coalesce("rep", "id")).alias("rep")), "heads")
    reps = named.where("n > 0 and id is not null and (rep is null or rep = id)")

    # Blocks of band keys. A large key is dealt into blocks, each with the key's smallest id as pivot.
    keyed = reps.select("id", F.explode("bands").alias("key"))
    groups = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("m"), F.min("id").alias("pivot"), F.sum(F.xxhash64("id").cast("decimal(20,0)")).alias("who")).where("m > 1")
    groups = groups.groupBy("m", "pivot", "who").agg(F.min("key").alias("key"))
    groups = cut(groups.select("key", "pivot", F.ceil(F.col("m") / (block_rows - 1)).alias("blocks")), "bands")
    links = spark.createDataFrame([], "a bigint, b bigint")
    if not groups.isEmpty():
        members = keyed.join(groups, "key").select("key", F.pmod(F.xxhash64("id"), F.col("blocks")).alias("block"), "id")
        pivots = groups.select("key", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)).alias("block"), F.col("pivot").alias("id"))
        links = _join_blocks(d, members.unionByName(pivots).distinct().withColumn("comp", F.col("id")), words, percent, broadcast_ids)
    # Rows of one id are one node, whatever their texts.
    twice = heads.where("id is not null").groupBy("id").agg(F.min("rep").alias("b"), F.max("rep").alias("hi")).where("b < hi")
    if not twice.isEmpty():
        links = links.unionByName(heads.join(twice.select("id", "b"), "id").select(F.col("rep").alias("a"), "b").where("a <> b").distinct())
    first = components(links)
    drop(groups)

    # What parts still share between components.
    comp_of = F.coalesce("root", "id")
    side = small_side(first, broadcast_ids)
    mine = reps.select("id", "n", "parts").join(side, F.col("id") == F.col("v"), "left").select("id", "n", comp_of.alias("comp"), "parts")
    held = mine = cut(mine, "mine") if side is first else mine  # a join by shuffle is done once
    mine = mine.select("id", "n", "comp", F.explode("parts").alias("key"))
    met = cut(mine.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("key"), "parts")
    last = first
    n_met = met.count()
    if n_met:
        left = _pairs_left(signs, mine, F.broadcast(met) if n_met <= broadcast_keys else met, percent, prune_rows)
        if not left.isEmpty():
            stars = left.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / (block_rows - 1)).alias("blocks"))
            ends = left.join(stars, "a").select(F.col("a").alias("key"), F.pmod(F.xxhash64("b"), F.col("blocks")).alias("block"), F.col("b").alias("id"))
            hubs = stars.select(F.col("a").alias("key"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)).alias("block"), F.col("a").alias("id"))
            members = ends.unionByName(hubs).distinct().join(side, F.col("id") == F.col("v"), "left").select("key", "block", "id", comp_of.alias("comp"))
            more = _join_blocks(d, members, words, percent, broadcast_ids)
            last = components(first.select(F.col("v").alias("a"), F.col("root").alias("b")).unionByName(more))
        drop(left)
    drop(met, signs, equal, held if side is first else None)
    out = heads.join(last, F.col("rep") == F.col("v"), "left")
    return out.select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), F.coalesce("root", "rep").alias("component_id"))


def _pairs_left(signs: DataFrame, mine: DataFrame, met: DataFrame, percent: int, prune_rows: int) -> DataFrame:
    """The pairs a, b of different components with a common part key that may link, as a cut table."""
    here = cut(mine.join(met, "key").select("key", "id", "comp", "n"), "meeting")
    rest = here.groupBy("key").agg(F.count(F.lit(1)).alias("m"), F.sum(F.xxhash64("id").cast("decimal(20,0)")).alias("who"))
    rest = rest.groupBy("m", "who").agg(F.min("key").alias("key"))
    rest = rest.select("key", F.ceil(F.col("m") * 2 / prune_rows).alias("blocks"))
    spread = here.join(rest, "key").withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks"))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)))
    spread = spread.join(signs.select(F.col("id").alias("id_"), "bits"), F.col("id") == F.col("id_"))
    meeting = spread.select("key", (F.least("own", "other") * F.col("blocks") + F.greatest("own", "other")).alias("block"), "id", "comp", "n", "bits")
    left = cut(_prune(meeting, percent).distinct(), "pairs")
    drop(here)
    return left


def one_of_each(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """The documents that are the smallest of their component; each input row with that id."""
    gone = jaccard_components(docs, id_col=id_col, **options).where("component_id < doc_id").select(F.col("doc_id").alias("__gone"))
    rows = whole_rows(docs, __key=F.col(id_col).cast("bigint"))
    return unpacked(rows.join(small_side(cut(gone.distinct(), "gone")), F.col("__key") == F.col("__gone"), "left_anti"), docs.columns)


__all__ = ["Partition", "SetTrie", "block_links", "jaccard_components", "one_of_each", "shingle_sets"]
