"""Language identification: scripts narrow the candidates, Viterbi labels spans.

A word is a maximal run of letters. Its score for a language is the log-likelihood of its letter
trigrams (word edges included), from counts over all training documents; a language is a candidate
for a word only if it uses the script of the word's first letter. Over a document's words, Viterbi
finds the labelling with the largest sum of scores less a penalty for each change of language, so a
document of several languages comes out as spans. The document's language has most letters.

Exact short cut. Let b be the best language for all words. In a labelling that uses b somewhere, j
neighbouring runs of other languages cost at least j changes; so if no run gains more than the
penalty over b by any one language, such a labelling is no better. A labelling without b is another
constant one, or has a change and gains at most the sum, over all words, of the best other language's
lead over b; so if that sum is within the penalty too, b throughout is a best labelling, and the
dynamic program is not run.

Memory is bounded by characters, not rows: texts are taken in slices, a longer text in pieces that end
between words, and documents whose lengths differ are advanced together only up to a number of words.

Counts are sums of fixed-size tables over all labelled training documents (2**16 hashed trigrams per
language); the model has that size whatever the input.

Defined results: null text, or one without a letter, is ``und`` with score 0; with no training
document everything is ``und``; repeated rows are rows of their own; ties go to the first language in
order; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import sys
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back, is_training, text_slices

_BITS = 16
#: First and last code point of scripts; everything else with letters is script 0.
SCRIPTS = (
    ("Latin", 0x41, 0x24F), ("Greek", 0x370, 0x3FF), ("Cyrillic", 0x400, 0x52F), ("Armenian", 0x530, 0x58F), ("Hebrew", 0x590, 0x5FF), ("Arabic", 0x600, 0x77F),
    ("Devanagari", 0x900, 0x97F), ("Bengali", 0x980, 0x9FF), ("Tamil", 0xB80, 0xBFF), ("Thai", 0xE00, 0xE7F), ("Georgian", 0x10A0, 0x10FF), ("Hangul", 0x1100, 0x11FF),
    ("Latin", 0x1E00, 0x1EFF), ("Kana", 0x3040, 0x30FF), ("Han", 0x3400, 0x9FFF), ("Hangul", 0xAC00, 0xD7AF),
)

_tables: list[np.ndarray] = []


def _code_tables() -> list[np.ndarray]:
    """By code point: the lower-case letter or 0, and the script."""
    if not _tables:
        letter, script = np.zeros(sys.maxunicode + 1, np.uint32), np.zeros(sys.maxunicode + 1, np.uint8)
        for i in range(0x3400):
            c = chr(i)
            if unicodedata.category(c)[0] == "L":
                low = c.lower()
                letter[i] = ord(low) if len(low) == 1 else i
        for lo, hi in ((0x3400, 0x4DC0), (0x4E00, 0xA48D), (0xA4D0, 0xA4FE), (0xA500, 0xA60D), (0xA610, 0xA620), (0xAC00, 0xD7A4), (0xF900, 0xFADA), (0x20000, 0x2A6E0), (0x2A700, 0x323B0)):
            letter[lo:hi] = np.arange(lo, hi)
        for i in [*range(0xA60D, 0xAC00), *range(0xFB00, 0x10000), *range(0x10000, 0x20000)]:
            if chr(i).isalpha():
                letter[i] = i
        names = list(dict.fromkeys(n for n, _, _ in SCRIPTS))
        for name, lo, hi in SCRIPTS:
            script[lo : hi + 1] = names.index(name) + 1
        _tables[:] = [letter, script]
    return _tables


def trigrams(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Trigram cells of all letters, the first letter of each word, the words' scripts, and the number of words up to the end of each text."""
    letter, script = _code_tables()
    raw = np.frombuffer(("\n" + "\n".join(texts) + "\n").encode("utf-32-le", "surrogatepass"), "<u4")
    c = letter[raw]
    inside = c > 0
    at = np.flatnonzero(inside)
    mid = c[at].astype(np.uint64)
    h = (c[at - 1].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) ^ (mid * np.uint64(0xC2B2AE3D27D4EB4F)) ^ ((c[at + 1].astype(np.uint64) + np.uint64(1)) * np.uint64(0x165667B19E3779F9))
    cell = ((h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - _BITS)
    first = np.flatnonzero(~inside[at - 1])
    stops = np.cumsum([len(t) + 1 for t in texts])
    words = np.searchsorted(at[first], stops, "right") if len(first) else np.zeros(len(texts), np.int64)
    return cell.astype(np.int64), first, script[raw[at[first]]], words


def slices(texts: list[str], most: int = 1 << 20) -> Iterator[tuple[list[str], list[int]]]:
    """The texts in order, cut between words where they are long: lists of pieces of about ``most`` characters with the texts' numbers."""
    letter, _ = _code_tables()
    pieces, owners, held = [], [], 0
    for k, t in enumerate(texts):
        at = 0
        while at < len(t) or (at == 0 and not t):
            stop = min(len(t), at + most)
            while stop < len(t) and letter[ord(t[stop])]:
                stop += 1
            if pieces and held + stop - at > most:
                yield pieces, owners
                pieces, owners, held = [], [], 0
            pieces.append(t[at:stop])
            owners.append(k)
            held += stop - at
            if not t:
                break
            at = stop
    if pieces:
        yield pieces, owners


class Model:
    def __init__(self, languages: list[str], counts: np.ndarray, scripts: np.ndarray, penalty: float) -> None:
        """counts: cells x languages; scripts: words of each script x languages."""
        self.languages, self.penalty = languages, penalty
        total = counts.sum(axis=0)
        self.score = np.log((counts + 0.5) / (total + 0.5 * len(counts))).astype(np.float32)
        share = scripts / np.maximum(scripts.sum(axis=0), 1)
        uses = share >= 0.001
        uses[~uses.any(axis=1)] = True  # a script that nobody uses narrows nothing
        self.bar = np.where(uses, 0.0, -60.0).astype(np.float32)

    def word_scores(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """words x languages, letters of each word, and the number of words up to the end of each text."""
        scores, letters, count = [np.zeros((0, len(self.languages)), np.float32)], [np.zeros(0, np.int64)], np.zeros(len(texts), np.int64)
        for pieces, owners in slices(texts):
            cell, first, script, words = trigrams(pieces)
            np.add.at(count, owners, np.diff(words, prepend=0))
            if len(first):
                s = np.stack([np.add.reduceat(self.score[:, k][cell], first) for k in range(len(self.languages))], axis=1)
                scores.append(s + self.bar[script])
                letters.append(np.diff(np.append(first, len(cell))))
        return np.concatenate(scores), np.concatenate(letters), np.cumsum(count)

    def constant_is_best(self, s: np.ndarray, best: int) -> bool:
        """No run of words gains more than the penalty by another language, nor all words together by any of them."""
        lead = s.astype(np.float64) - s[:, best : best + 1]
        lead[:, best] = -np.inf
        if lead.shape[1] > 1 and lead.max(axis=1).sum() > self.penalty:
            return False
        for k in range(s.shape[1]):
            if k != best:
                c = np.concatenate([[0.0], np.cumsum(lead[:, k])])
                if (c - np.minimum.accumulate(c)).max() > self.penalty:
                    return False
        return True

    def viterbi(self, many: list[np.ndarray], most_words: int = 1 << 19) -> list[np.ndarray]:
        """Best labels of the words of several documents, those of like length advanced together."""
        out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(many)
        order = sorted((i for i in range(len(many)) if len(many[i])), key=lambda i: -len(many[i]))
        n = self.score.shape[1]
        while order:
            take = max(1, min(256, most_words // len(many[order[0]])))  # all are padded to the longest
            some, order = order[:take], order[take:]
            sizes = np.array([len(many[i]) for i in some])
            s = np.zeros((sizes[0], len(some), n), np.float32)
            for j, i in enumerate(some):
                s[: sizes[j], j] = many[i]
            back = np.zeros(s.shape, np.int16)
            v = s[0].astype(np.float64)
            at_end = np.zeros((len(some), n))
            active = np.searchsorted(-sizes, -np.arange(1, sizes[0] + 1), "right")
            for t in range(1, sizes[0]):
                a = active[t]
                if a < active[t - 1]:
                    at_end[a : active[t - 1]] = v[a : active[t - 1]]
                best = v[:a].argmax(axis=1)
                jump = v[np.arange(a), best] - self.penalty
                stay = v[:a] >= jump[:, None]
                back[t, :a] = np.where(stay, np.arange(n), best[:, None])
                v[:a] = np.where(stay, v[:a], jump[:, None]) + s[t, :a]
            at_end[: active[-1]] = v[: active[-1]]
            for j, i in enumerate(some):
                lab = np.zeros(sizes[j], np.int64)
                lab[-1] = at_end[j].argmax()
                for t in range(sizes[j] - 1, 0, -1):
                    lab[t - 1] = back[t, j, lab[t]]
                out[i] = lab
        return out

    def label(self, texts: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
        """Labels and letter counts of each text's words."""
        s, letters, words = self.word_scores(texts)
        cuts = np.concatenate([[0], words]).tolist()
        out, hard = [], []
        for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
            best = int(s[a:b].sum(axis=0, dtype=np.float64).argmax()) if b > a else 0
            out.append((np.full(b - a, best), letters[a:b]))
            if b > a and not self.constant_is_best(s[a:b], best):
                hard.append(k)
        for k, lab in zip(hard, self.viterbi([s[cuts[k] : cuts[k + 1]] for k in hard]), strict=True):
            out[k] = (lab, out[k][1])
        return out


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", penalty: float = 15.0) -> Model:
    """Count over all training documents. Bounded: languages x (2**16 cells and the scripts)."""
    schema = "lang string, cell int, n bigint"

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = np.array(batch.column(0).to_pylist(), object)
            for lang in dict.fromkeys(langs.tolist()):
                rows = np.flatnonzero(langs == lang)
                for pieces, _ in slices(batch.column(1).take(pa.array(rows)).to_pylist()):
                    cell, _, script, _ = trigrams(pieces)
                    total = sums.setdefault(lang, np.zeros((1 << _BITS) + 256, np.int64))
                    total[: 1 << _BITS] += np.bincount(cell, minlength=1 << _BITS)
                    total[1 << _BITS :] += np.bincount(script, minlength=256)
        for lang, total in sums.items():
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int32()), pa.array(total[at])], names=["lang", "cell", "n"])

    rows = docs.where(is_training(F.col(id_col)) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).alias("text"))
    got = rows.mapInArrow(count, schema).groupBy("lang", "cell").agg(F.sum("n").alias("n")).toArrow()
    languages = sorted(set(got["lang"].to_pylist()))
    where = {x: k for k, x in enumerate(languages)}
    table = np.zeros(((1 << _BITS) + 256, len(languages)))
    if languages:
        table[got["cell"].to_numpy(), [where[x] for x in got["lang"].to_pylist()]] = got["n"].to_numpy()
    return Model(languages, table[: 1 << _BITS], table[1 << _BITS :], penalty)


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", slice_chars: int = 1 << 21) -> DataFrame:
    """doc_id, held_out, lang_pred, score (share of letters in that language), spans (language, words)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("lang_pred", pa.string()), ("score", pa.float64()), ("spans", pa.list_(pa.struct([("lang", pa.string()), ("words", pa.int64())])))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        names = m.languages
        for batch in batches:
            texts = [t or "" for t in batch.column(2).to_pylist()]
            ends = np.cumsum([len(t) for t in texts])
            at = 0
            while at < len(texts):
                stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + slice_chars, "right")))
                pred, score, spans = [], [], []
                for lab, letters in m.label(texts[at:stop]) if names else [(np.zeros(0, int), None)] * (stop - at):
                    if not len(lab):
                        pred.append("und")
                        score.append(0.0)
                        spans.append([])
                        continue
                    per = np.bincount(lab, weights=letters, minlength=len(names))
                    best = int(per.argmax())
                    pred.append(names[best])
                    score.append(float(per[best] / per.sum()))
                    cut = np.flatnonzero(np.diff(lab)) + 1
                    edges = np.concatenate([[0], cut, [len(lab)]])
                    spans.append([{"lang": names[lab[a]], "words": int(b - a)} for a, b in zip(edges[:-1], edges[1:], strict=True)])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, stop - at), batch.column(1).slice(at, stop - at), pa.array(pred), pa.array(score), pa.array(spans, schema.field("spans").type)], schema=schema)
                at = stop

    rows = docs.select(F.col(id_col).cast("bigint").alias("__id"), (~is_training(F.col(id_col))).alias("__held"), F.col(text_col).cast("string").alias("__t"))
    return rows.mapInArrow(run, "doc_id bigint, held_out boolean, lang_pred string, score double, spans array<struct<lang:string,words:bigint>>")


def filtered(docs: DataFrame, model: Model, text_col: str = "text", lang_col: str = "lang", slice_chars: int = 1 << 21) -> DataFrame:
    """The documents whose prediction is not ``und``, those of several languages among them. Same columns; a language column has the prediction from here on."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at, lang = docs.columns.index(text_col), docs.columns.index(lang_col) if lang_col in docs.columns else None
    docs = docs if lang is None else docs.withColumn(lang_col, F.col(lang_col).cast("string"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches if m.languages else ():
            for a, b in text_slices(batch, at, slice_chars):
                part = batch.slice(a, b - a)
                pred = []
                for lab, letters in m.label([t or "" for t in part.column(at).to_pylist()]):
                    pred.append(m.languages[int(np.bincount(lab, weights=letters).argmax())] if len(lab) else None)
                columns, found = list(part.columns), pa.array(pred, pa.string())
                if lang is not None:
                    columns[lang] = found
                yield pa.RecordBatch.from_arrays(columns, names=part.schema.names).filter(found.is_valid())
        give_back()

    return docs.mapInArrow(run, docs.schema)
