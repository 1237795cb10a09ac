"""Token ids in wavelet-matrix files, one file per shard.

File: a fixed head, a JSON description, then compressed parts. Plane b holds one bit of every id, most
significant first; after each plane the ids are stably parted into zeros and ones. A plane is cut
into blocks of ``BLOCK`` bits, each compressed by itself, with the number of ones before each block
beside it, so one access, rank or select reads one block per plane, not the file. Document ids and
starts are two more compressed parts.

Operations of ``WaveletFile``: access(i), count(token, lo, hi), find(token, k) - the place of the k-th
occurrence -, document(i), ids() - everything, by undoing the partings from the last plane up.

Writing: rows are range-partitioned by document id and sorted, so the shards in the order of their
names hold the documents in ascending order; executors write each file under another name and rename
it, so a repeated task only writes the same file again. Encoding goes through the tokenizers library; equal
pieces of text between its own splits are encoded once per worker and looked up by a 64-bit
fingerprint. A text with marks or letters whose lower case is not one letter of the same class is encoded whole.

Defined results: a null or empty text is a document of the end id alone; repeated rows and ids are
documents each, next to one another; a null document id sorts first; a document is never split
between shards, so one longer than ``shard_tokens`` makes a longer shard; an empty table
writes no file and reads back as no rows; other columns are not read.
"""

from __future__ import annotations

import json
import struct
import sys
import unicodedata
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, new_path

MAGIC, BLOCK = b"WVMX0001", 1 << 15


# ---------------------------------------------------------------- the file


def pack(ids: np.ndarray, doc_ids: np.ndarray, starts: np.ndarray, width: int) -> bytes:
    """ids: unsigned integers below 2**width, else an error; doc_ids: int64 (null ids as the smallest); starts: first id of each document."""
    if len(ids) and int(np.max(ids)) >> width:
        raise ValueError(f"an id needs more than {width} bits")
    a, parts, planes = np.asarray(ids, np.uint16 if width <= 16 else np.uint32), [], []
    small = zstandard.ZstdCompressor(level=1).compress
    for b in range(width - 1, -1, -1):
        one = (a & a.dtype.type(1 << b)).astype(bool)
        bits = np.packbits(one)
        zero_side = np.compress(~one, a)
        blocks = [small(bits[i : i + BLOCK // 8].data) for i in range(0, len(bits), BLOCK // 8)]
        ones = np.add.reduceat(np.bitwise_count(bits), np.arange(0, len(bits), BLOCK // 8), dtype=np.int64) if len(bits) else np.zeros(0, np.int64)
        planes.append({"zeros": len(zero_side), "ones": np.concatenate([[0], np.cumsum(ones)]).tolist(), "sizes": [len(x) for x in blocks]})
        parts += blocks
        a = np.concatenate([zero_side, np.compress(one, a)])
    docs = [zlib.compress(np.asarray(x, "<i8").tobytes(), 1) for x in (doc_ids, starts)]
    head = zlib.compress(json.dumps({"n": len(ids), "width": width, "planes": planes, "docs": [len(x) for x in docs]}).encode())
    return MAGIC + struct.pack("<I", len(head)) + head + b"".join(docs) + b"".join(parts)


class WaveletFile:
    """Read side; ``data`` is bytes or a memory map of the file."""

    def __init__(self, data) -> None:
        assert bytes(data[:8]) == MAGIC, "not a wavelet file"
        (size,) = struct.unpack("<I", data[8:12])
        head, at = json.loads(zlib.decompress(data[12 : 12 + size])), 12 + size
        self.n, self.width, self._data = head["n"], head["width"], data
        self.doc_ids, self.starts = (np.frombuffer(zlib.decompress(data[i : i + k]), "<i8") for i, k in zip(np.cumsum([at, head["docs"][0]]).tolist(), head["docs"], strict=True))
        at += sum(head["docs"])
        self._planes = []
        for p in head["planes"]:
            ends = np.cumsum([at, *p["sizes"]])
            self._planes.append((p["zeros"], p["ones"], ends))
            at = int(ends[-1])

    def _block(self, plane: int, k: int) -> np.ndarray:
        ends = self._planes[plane][2]
        raw = zstandard.ZstdDecompressor().decompress(self._data[int(ends[k]) : int(ends[k + 1])])
        return np.unpackbits(np.frombuffer(raw, np.uint8), count=min(BLOCK, self.n - k * BLOCK))

    def _rank(self, plane: int, i: int) -> int:
        """Ones among the first i bits of a plane."""
        k, rest = divmod(i, BLOCK)
        return self._planes[plane][1][k] + (int(self._block(plane, k)[:rest].sum()) if rest else 0)

    def _select(self, plane: int, bit: int, j: int) -> int:
        """Place of the j-th (from 0) bit of this kind in a plane."""
        ones = np.asarray(self._planes[plane][1])
        before = ones if bit else np.minimum(np.arange(len(ones)) * BLOCK, self.n) - ones
        k = int(np.searchsorted(before, j, "right")) - 1
        return k * BLOCK + int(np.flatnonzero(self._block(plane, k) == bit)[j - before[k]])

    def access(self, i: int) -> int:
        value = 0
        for p, (zeros, _, _) in enumerate(self._planes):
            bit, ones = int(self._block(p, i // BLOCK)[i % BLOCK]), self._rank(p, i)
            value, i = value * 2 + bit, zeros + ones if bit else i - ones
        return value

    def _range(self, token: int, lo: int, hi: int) -> tuple[int, int]:
        for p, (zeros, _, _) in enumerate(self._planes):
            a, b = self._rank(p, lo), self._rank(p, hi)
            lo, hi = (zeros + a, zeros + b) if token >> (self.width - 1 - p) & 1 else (lo - a, hi - b)
        return lo, hi

    def count(self, token: int, lo: int = 0, hi: int | None = None) -> int:
        a, b = self._range(token, lo, self.n if hi is None else hi)
        return b - a

    def find(self, token: int, k: int) -> int:
        """Place of the k-th occurrence from 0; IndexError if there are fewer."""
        lo, hi = self._range(token, 0, self.n)
        if not 0 <= k < hi - lo:
            raise IndexError(k)
        i = lo + k
        for p in range(self.width - 1, -1, -1):
            bit = token >> (self.width - 1 - p) & 1
            i = self._select(p, bit, i - self._planes[p][0] if bit else i)
        return i

    def document(self, d: int) -> list[int]:
        """The ids of the d-th document, by access alone."""
        end = self.starts[d + 1] if d + 1 < len(self.starts) else self.n
        return [self.access(i) for i in range(int(self.starts[d]), int(end))]

    def ids(self) -> np.ndarray:
        kind = np.uint16 if self.width <= 16 else np.uint32
        v, large = np.zeros(self.n, kind), zstandard.ZstdDecompressor().decompress
        for p in range(self.width - 1, -1, -1):
            zeros, _, ends = self._planes[p]
            raw = b"".join(large(self._data[a:b]) for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True))
            one = np.unpackbits(np.frombuffer(raw, np.uint8), count=self.n).view(bool)
            up = np.empty(self.n, kind)
            up[np.flatnonzero(~one)] = v[:zeros]
            up[np.flatnonzero(one)] = v[zeros:] | kind(1 << (self.width - 1 - p))
            v = up
        return v


# ---------------------------------------------------------------- encoding

LETTER, DIGIT, BLANK, OTHER, ODD = 0, 1, 2, 3, 4
#: The settings of the tokenizer file whose splits the classes below follow.
KNOWN = {
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]},
    "post_processor": None,
}


def _classes() -> np.ndarray:
    """The class of every character by which the tokenizer splits; ODD: its neighbours may change with it."""
    kinds = np.full(sys.maxunicode + 1, ODD, np.uint8)
    for i in [*range(0x1100), *range(0x1200, 0x3400), 0x4E00, 0xAC00, *range(0xFE30, 0x10000), *range(0x1F000, 0x1FB00)]:
        c = chr(i)
        g = unicodedata.category(c)
        kinds[i] = OTHER
        if unicodedata.normalize("NFC", c) != c or c == "\u03a3":  # a final sigma is lower-cased otherwise
            kinds[i] = ODD
        elif g[0] == "L":
            low = c.lower()
            kinds[i] = LETTER if len(low) == 1 and unicodedata.category(low)[0] == "L" else ODD
        elif g[0] == "N":
            kinds[i] = DIGIT if c.lower() == c else ODD
        elif c in " \t\n\r\x0b\x0c":
            kinds[i] = BLANK
        elif g[0] in "MZ" or g in ("Cc", "Cn", "Cs", "Co", "Cf") or c.isspace() or c.lower() != c:
            kinds[i] = ODD
    kinds[0x3400:0x4DC0] = kinds[0x4E00:0xA000] = kinds[0xAC00:0xD7A4] = LETTER  # ideographs and Hangul syllables
    return kinds


class PieceEncoder:
    """Whole texts to ids. Pieces are kept for up to ``most_pieces`` different ones, then forgotten."""

    def __init__(self, path: str, most_pieces: int = 800_000, batch_chars: int = 1 << 22) -> None:
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        about = json.loads(self.tokenizer.to_str())
        self.special = [t["content"] for t in about["added_tokens"]]
        plain = {k: about.get(k) for k in KNOWN} == KNOWN and about["model"]["type"] == "BPE"
        self.by_piece = plain and not any(t["normalized"] or t["single_word"] or t["lstrip"] or t["rstrip"] for t in about["added_tokens"])
        shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b]
        self.byte_chars = {b: chr(256 + k) for k, b in enumerate(b for b in range(256) if b not in shown)}
        self.kinds, self.most, self.batch = _classes(), most_pieces, batch_chars
        step, back = 0x9E3779B97F4A7C15, pow(0x9E3779B97F4A7C15, -1, 1 << 64)
        self.up, self.down = (np.cumprod(np.concatenate([[np.uint64(1)], np.full(batch_chars, x, np.uint64)]), dtype=np.uint64) for x in (np.uint64(step), np.uint64(back)))
        self.forget()

    def forget(self) -> None:
        self.index: dict[int, int] = {}
        self.texts: list[str] = []
        self.ids, self.ends = np.zeros(1 << 16, np.uint32), np.zeros(1 << 16, np.int64)
        self.used = self.pieces = 0

    def _learn(self, texts: list[str], marks: list[int]) -> None:
        """Encode new pieces and remember them. Plain pieces of one kind go to the library's model; others through its whole chain."""
        plain, whole, table = self.tokenizer.model.tokenize, self.tokenizer.encode, self.byte_chars
        got = [whole(x, add_special_tokens=False).ids if "'" in x else [t.id for t in plain(x.lower() if x.isascii() else x.lower().encode().decode("latin-1").translate(table))] for x in texts]
        sizes = np.fromiter(map(len, got), np.int64, len(got))
        total = int(sizes.sum())
        while self.used + total > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        while self.pieces + len(got) > len(self.ends):
            self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
        self.ids[self.used : self.used + total] = np.fromiter(chain.from_iterable(got), np.uint32, total)
        self.ends[self.pieces : self.pieces + len(got)] = self.used + np.cumsum(sizes)
        self.index.update(zip(marks, range(self.pieces, self.pieces + len(got)), strict=True))
        self.texts += texts
        self.used += total
        self.pieces += len(got)

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """ids of each text, in order."""
        if not self.by_piece:
            return [self._whole(t) for t in texts]
        out: list[np.ndarray] = []
        group: list[str] = []
        chars = 0
        for t in texts:
            if group and chars + len(t) + 1 >= self.batch:
                out += self._encode(group)
                group, chars = [], 0
            if len(t) + 2 >= self.batch:
                out.append(self._whole(t))
                continue
            group.append(t)
            chars += len(t) + 1
        return out + (self._encode(group) if group else [])

    def _whole(self, text: str) -> np.ndarray:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)

    def _encode(self, texts: list[str]) -> list[np.ndarray]:
        joined = "\n".join(texts) + "\n"
        c = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), "<u4")
        kind = self.kinds[c]
        stops = np.cumsum([len(t) + 1 for t in texts])
        odd = set(np.searchsorted(stops, np.flatnonzero(kind == ODD), "right").tolist())
        odd.update(i for x in self.special if x in joined for i, t in enumerate(texts) if x in t)
        c = c + ((c >= 65) & (c <= 90)).astype(np.uint32) * 32
        blank = kind == BLANK
        first = np.empty(len(c), bool)
        first[0] = True
        np.not_equal(kind[1:], kind[:-1], out=first[1:])
        first |= kind == DIGIT
        if (quote := np.flatnonzero(c == 39)).size:  # a contraction may start here: the word stays whole
            word = np.cumsum(blank)
            mixed = np.zeros(int(word[-1]) + 1, bool)
            mixed[word[quote]] = True
            after = np.empty(len(c), bool)
            after[0], after[1:] = True, blank[:-1]
            first = np.where(mixed[word] & ~blank, after, first)
        begin = np.flatnonzero(first)
        end = np.append(begin[1:], len(c))
        begin, end = (x[~blank[begin]] for x in (begin, end))
        if not len(begin):
            return [self._whole(t) if i in odd else np.zeros(0, np.uint32) for i, t in enumerate(texts)]
        total = np.concatenate([[np.uint64(0)], np.cumsum((c.astype(np.uint64) + np.uint64(1)) * self.up[: len(c)], dtype=np.uint64)])
        mark = (total[end] - total[begin]) * self.down[begin]
        mark ^= mark >> np.uint64(29)
        unique, where, inverse = np.unique(mark, return_index=True, return_inverse=True)
        # A fingerprint only proposes: each piece is compared with the first of its mark here, and that one with the piece kept.
        size, rep = end - begin, begin[where][inverse]
        flat = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
        wrong = (end - begin) != (end[where] - begin[where])[inverse]
        reach = np.minimum(np.repeat(rep, size) + flat, len(c) - 1)
        wrong |= np.logical_or.reduceat(c[reach] != c[np.repeat(begin, size) + flat], np.cumsum(size) - size)
        get = self.index.get
        at = np.fromiter((get(m, -1) for m in unique.tolist()), np.int64, len(unique))
        if (old := np.flatnonzero(at >= 0)).size:
            kept = self.texts
            here = zip(at[old].tolist(), begin[where[old]].tolist(), end[where[old]].tolist(), strict=True)
            other = [len(kept[k]) != j - i or kept[k].lower() != joined[i:j].lower() for k, i, j in here]
            if any(other):
                wrong |= np.isin(inverse, old[np.array(other)])
        odd.update(np.searchsorted(stops, begin[wrong], "right").tolist())
        if (new := np.flatnonzero(at < 0)).size:
            if self.pieces + len(new) > self.most and self.pieces:
                self.forget()
                new = np.arange(len(unique))
            b, e = begin[where[new]].tolist(), end[where[new]].tolist()
            first_new = self.pieces
            self._learn([joined[i:j] for i, j in zip(b, e, strict=True)], unique[new].tolist())
            at[new] = np.arange(first_new, first_new + len(new))
        stop = self.ends[at]
        start = np.where(at > 0, self.ends[at - 1], 0)
        size = (stop - start)[inverse]  # ids of each piece
        ends = np.cumsum(size)
        ids = self.ids[np.repeat(start[inverse] - (ends - size), size) + np.arange(ends[-1])]
        last = np.searchsorted(begin, stops)  # pieces before the end of each text
        cuts = np.concatenate([[0], ends])[last]
        out = np.split(ids, cuts[:-1])
        for i in odd:
            out[i] = self._whole(texts[i])
        return out


_encoders: dict[str, PieceEncoder] = {}


def encoder(path: str) -> PieceEncoder:
    if path not in _encoders:
        _encoders[path] = PieceEncoder(path)
    return _encoders[path]


# ---------------------------------------------------------------- Spark

MANIFEST = "part int, shard int, name string, n_docs bigint, n_tokens bigint, n_bytes bigint"


def _put(folder: str, name: str, data: bytes) -> None:
    from pyarrow.fs import FileSystem, FileType

    fs, path = FileSystem.from_uri(folder)
    fs.create_dir(path, recursive=True)
    with fs.open_output_stream(f"{path}/.{name}.{id(data)}") as f:
        f.write(data)
    if fs.get_file_info(f"{path}/{name}").type != FileType.NotFound:
        fs.delete_file(f"{path}/{name}")
    fs.move(f"{path}/.{name}.{id(data)}", f"{path}/{name}")


def id_bits(tokenizer: str, end_id: int) -> int:
    """Bits of the largest id that can occur."""
    from tokenizers import Tokenizer

    return max(1, end_id, *Tokenizer.from_file(tokenizer).get_vocab(with_added_tokens=True).values()).bit_length()


def write(docs: DataFrame, folder: str, tokenizer: str, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", shard_tokens: int = 1 << 21) -> DataFrame:
    """Write the shards and return their manifest: part, shard, name, n_docs, n_tokens, n_bytes."""
    width = id_bits(tokenizer, end_id)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, enc, done = TaskContext.get().partitionId(), encoder(tokenizer), 0
        ids: list[np.ndarray] = []
        names: list[int] = []
        held = 0

        def flush() -> pa.RecordBatch:
            nonlocal ids, names, held, done
            sizes = np.array([len(x) for x in ids])
            blob = pack(np.concatenate(ids), np.array(names), np.cumsum(sizes) - sizes, width)
            name = f"ids-{part:07d}-{done:06d}.wvm"
            _put(folder, name, blob)
            row = {"part": [part], "shard": [done], "name": [name], "n_docs": [len(names)], "n_tokens": [held], "n_bytes": [len(blob)]}
            ids, names, held, done = [], [], 0, done + 1
            return pa.RecordBatch.from_pydict(row, pa.schema([("part", pa.int32()), ("shard", pa.int32()), ("name", pa.string()), ("n_docs", pa.int64()), ("n_tokens", pa.int64()), ("n_bytes", pa.int64())]))

        end = np.array([end_id], np.uint32)
        for batch in batches:
            for k in range(0, batch.num_rows, 1024):
                some = batch.slice(k, 1024)
                for doc, got in zip(some.column(0).to_pylist(), enc.encode([t or "" for t in some.column(1).to_pylist()]), strict=True):
                    got = np.concatenate([got, end])
                    ids.append(got)
                    names.append(-(1 << 63) if doc is None else doc)
                    held += len(got)
                    if held >= shard_tokens:
                        yield flush()
        if names:
            yield flush()

    rows = docs.select(F.col(id_col).cast("bigint").alias("__id"), F.col(text_col).cast("string").alias("__t"), F.xxhash64(F.col(text_col)).alias("__h"))
    rows = rows.repartitionByRange(F.col("__id").asc_nulls_first(), F.col("__h")).sortWithinPartitions(F.col("__id").asc_nulls_first(), "__h")
    return cut(rows.select("__id", "__t").mapInArrow(run, MANIFEST), "manifest")


def read(spark: SparkSession, folder: str, manifest: DataFrame) -> DataFrame:
    """Per document, from the files: doc_id, start (ids of all documents before it), n_tokens, ids_crc32."""
    fields = pa.schema([("name", pa.string()), ("doc_id", pa.int64()), ("at", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, data in zip(batch.column(0), batch.column(1), strict=True):
                f = WaveletFile(memoryview(data.as_buffer()))
                raw, stops = f.ids().astype("<u4"), np.append(f.starts[1:], f.n)
                crc = [zlib.crc32(raw[a:b]) for a, b in zip(f.starts.tolist(), stops.tolist(), strict=True)]
                docs = pa.array(f.doc_ids, pa.int64(), mask=f.doc_ids == -(1 << 63))
                yield pa.RecordBatch.from_arrays([pa.array([name.as_py()] * len(crc)), docs, pa.array(f.starts), pa.array(stops - f.starts), pa.array(crc, pa.int64())], schema=fields)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.wvm").load(folder).select(F.element_at(F.split("path", "/"), -1).alias("name"), "content")
    order = W.orderBy("part", "shard").rowsBetween(W.unboundedPreceding, -1)  # a row per shard of millions of ids
    before = manifest.select(F.col("name").alias("__name"), F.coalesce(F.sum("n_tokens").over(order), F.lit(0)).alias("__before"))
    docs = files.mapInArrow(run, "name string, doc_id bigint, at bigint, n_tokens bigint, ids_crc32 bigint")
    return docs.join(before, F.col("name") == F.col("__name")).select("doc_id", (F.col("__before") + F.col("at")).alias("start"), "n_tokens", "ids_crc32", F.col("name").alias("shard"))


def encode(docs: DataFrame, tokenizer: str, **options) -> DataFrame:
    """Write all documents to files in the shared folder and read them back."""
    spark = docs.sparkSession
    folder = new_path(spark, "ids")
    manifest = write(docs, folder, tokenizer, **options)
    if manifest.isEmpty():
        return spark.createDataFrame([], "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint, shard string")
    return read(spark, folder, manifest)
