"""Language identification of words, spans and documents.

Every word (a run of letters) gets a log-likelihood under each learned language from
its character trigrams.  The script of its first letter narrows the candidates to the
languages that were seen in that script.  A Viterbi pass over the words, with a penalty
for every change of language, labels spans; the document's language is the one whose
spans hold most letters (ties: the smaller name), its score their share.  Letters count
for the score only when they are recognised: their word's script is one of the
language's, and together they are as likely as that language's training text, rather than
another's (``limit``: half-way between the two mean log-likelihoods a letter).

Trigram counts come from about ``TRAIN_DOCS`` whole documents per language, chosen by a
hash of their id among rows that are not held out; prediction covers every row.

Defined cases: null texts, empty texts and texts without a letter are ``und`` with score 0;
so is everything when no row has a language to learn from, as in an empty table; words in a
script that no learned language uses stay neutral, and a text of only such words has score
0; rows with a null id are held in (they can be learned from); equal texts get equal
results, and repeated rows are learned from as often as they come; very long texts are
split into pieces between words, a word longer than a piece inside; columns to carry may
have any names but those of the results.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import small_batches, table

BUCKETS = 1 << 16
#: Expected bound of training documents per language, and the number of languages, the most frequent ones, that are learned.
TRAIN_DOCS = 600
TRAIN_LANGS = 256
#: Cost, in nats, of changing the language between two words.
SWITCH = 12.0
SMOOTH = 0.5
#: A language uses a script when at least this share of its training letters is in it.
SCRIPT_SHARE = 0.01
UNLIKELY = -40.0
UND = "und"
#: Standard errors by which the mean log-likelihood of a short text may lie below the limit.
SLACK = 3.0
PIECE = 1 << 18

# First and last code points of the blocks of each script.
SCRIPTS = {
    "latin": [(0x41, 0x24F), (0x1E00, 0x1EFF), (0x2C60, 0x2C7F), (0xA720, 0xA7FF), (0xFF21, 0xFF5A)],
    "greek": [(0x370, 0x3FF), (0x1F00, 0x1FFF)],
    "cyrillic": [(0x400, 0x52F), (0x1C80, 0x1C8F), (0x2DE0, 0x2DFF), (0xA640, 0xA69F)],
    "armenian": [(0x530, 0x58F)],
    "hebrew": [(0x590, 0x5FF), (0xFB1D, 0xFB4F)],
    "arabic": [(0x600, 0x6FF), (0x750, 0x77F), (0x8A0, 0x8FF), (0xFB50, 0xFDFF), (0xFE70, 0xFEFF)],
    "devanagari": [(0x900, 0x97F), (0xA8E0, 0xA8FF)],
    "bengali": [(0x980, 0x9FF)],
    "tamil": [(0xB80, 0xBFF)],
    "thai": [(0xE00, 0xE7F)],
    "georgian": [(0x10A0, 0x10FF), (0x1C90, 0x1CBF)],
    "ethiopic": [(0x1200, 0x139F)],
    "kana": [(0x3040, 0x30FF), (0x31F0, 0x31FF), (0xFF66, 0xFF9D)],
    "hangul": [(0x1100, 0x11FF), (0x3130, 0x318F), (0xAC00, 0xD7AF)],
    "han": [(0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xF900, 0xFAFF)],
}
N_SCRIPTS = len(SCRIPTS) + 1


def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per code point of the basic plane: is it a letter, its simple lower case, its script (0: other)."""
    letter = np.array([chr(c).isalpha() for c in range(0x10000)])
    low = np.arange(0x10000, dtype=np.uint32)
    for c in range(0x10000):
        small = chr(c).lower()
        if len(small) == 1:
            low[c] = ord(small)
    script = np.zeros(0x10000, np.int8)
    for n, ranges in enumerate(SCRIPTS.values(), 1):
        for lo, hi in ranges:
            script[lo : hi + 1] = n
    return letter, low, script


class Words:
    """Splits texts into words of letters and hashes their trigrams."""

    def __init__(self) -> None:
        self.letter, self.low, self.script = _tables()

    def pieces(self, text: str) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """(starts, ends, script, trigram buckets of all letters in order) of the words of consecutive pieces."""
        at = 0
        while at < len(text):
            end = min(len(text), at + PIECE)
            if end < len(text):  # a word stays whole unless it is longer than a piece
                cut = end
                while cut > at and text[cut - 1].isalpha():
                    cut -= 1
                end = cut or end
                end = end if end > at else at + PIECE
            yield self._words(text[at:end], at)
            at = end

    def _words(self, text: str, at: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        basic = np.minimum(codes, 0xFFFF)
        beyond = codes > 0xFFFF
        letter = np.where(beyond, codes >= 0x20000, self.letter[basic])
        edge = np.diff(np.concatenate(([0], letter.astype(np.int8), [0])))
        starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        low = np.zeros(len(codes) + 2, np.uint32)
        low[1:-1] = np.where(letter, np.where(beyond, codes, self.low[basic]), 0)
        h = (low[:-2] * np.uint32(0x9E3779B1)) ^ (low[1:-1] * np.uint32(0x85EBCA77)) ^ (low[2:] * np.uint32(0xC2B2AE3D))
        h ^= h >> np.uint32(15)
        slot = ((h * np.uint32(0x2C1B3C6D)) >> np.uint32(16)).astype(np.int64)[letter]
        first = np.where(beyond[starts], 0, self.script[basic[starts]]) if len(starts) else np.empty(0, np.int64)
        return starts + at, ends + at, first, slot


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    words, counts = Words(), {}
    for b in batches:
        for text, lang in zip(b.column("text"), b.column("lang")):
            row = counts.setdefault(lang.as_py(), np.zeros(BUCKETS + N_SCRIPTS, np.int64))
            for starts, ends, script, slot in words.pieces(text.as_py() or ""):
                row[:BUCKETS] += np.bincount(slot, minlength=BUCKETS)
                row[BUCKETS:] += np.bincount(script, weights=ends - starts, minlength=N_SCRIPTS).astype(np.int64)
    for lang, row in counts.items():
        hit = np.flatnonzero(row)
        yield pa.RecordBatch.from_arrays([pa.array([lang] * len(hit), pa.string()), pa.array(hit, pa.int64()), pa.array(row[hit], pa.int64())], ["lang", "slot", "n"])


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def train(docs: DataFrame, per_language: int = TRAIN_DOCS) -> dict:
    """Log-probabilities of trigram buckets and the scripts of each language; (``TRAIN_LANGS`` x 65,536) counts reach the driver at most."""
    small_batches(docs.sparkSession)
    usable = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    sizes = usable.groupBy("lang").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "lang").limit(TRAIN_LANGS)
    share = F.least(F.lit(1.0), F.lit(float(per_language)) / F.col("n"))
    sizes = F.broadcast(sizes.select("lang", (share * (1 << 30)).cast("long").alias("__top")))  # one row per language
    sample = usable.select("doc_id", "text", "lang").join(sizes, "lang").where(F.pmod(F.xxhash64("doc_id", F.lit("lang")), F.lit(1 << 30)) < F.col("__top"))
    got = sample.select("text", "lang").mapInArrow(_count, "lang string, slot long, n long").groupBy("lang", "slot").agg(F.sum("n").alias("n")).collect()
    langs = sorted({r["lang"] for r in got})
    counts = np.zeros((len(langs), BUCKETS + N_SCRIPTS))
    for r in got:
        counts[langs.index(r["lang"]), r["slot"]] = r["n"]
    grams, scripts = counts[:, :BUCKETS] + SMOOTH, counts[:, BUCKETS:]
    logp = np.log(grams / grams.sum(axis=1, keepdims=True)) if langs else grams
    # Mean and spread of a letter's log-likelihood in its own language; the best mean that another language's letters reach.
    share = counts[:, :BUCKETS] / np.maximum(1, counts[:, :BUCKETS].sum(axis=1, keepdims=True))
    mean = share @ logp.T
    own = np.diag(mean)
    spread = np.sqrt(np.maximum(0, (share * logp**2).sum(axis=1) - own**2))
    other = np.where(np.eye(len(langs), dtype=bool), -np.log(BUCKETS), mean).max(axis=0) if langs else own
    uses = scripts >= SCRIPT_SHARE * np.maximum(1, scripts.sum(axis=1, keepdims=True))
    return {"langs": langs, "logp": np.ascontiguousarray(logp.T, dtype=np.float32), "uses": np.ascontiguousarray(uses.T), "limit": (own + np.minimum(own, other)) / 2, "spread": spread}


def word_scores(words: Words, model: dict, text: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and per-language scores of a text's words."""
    n = len(model["langs"])
    parts = []
    for starts, ends, script, slot in words.pieces(text):
        if not len(starts):
            continue
        length = ends - starts
        at = np.concatenate(([0], np.cumsum(length)[:-1]))
        s = np.add.reduceat(model["logp"][slot], at, axis=0)
        allowed = model["uses"][script]
        known = allowed.any(axis=1)
        s = np.where(known[:, None], np.where(allowed, s, s + UNLIKELY * length[:, None]), 0)
        parts.append((starts, ends, s))
    if not parts:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.empty((0, n), np.float32)
    return tuple(np.concatenate(p) for p in zip(*parts))


def recognised(model: dict, top: int, label: np.ndarray, length: np.ndarray, scores: np.ndarray) -> float:
    """Share of a text's letters that are recognised as language ``top``."""
    own = scores[:, top]
    # A word without a candidate script scores 0 everywhere; one in a script of other languages only, less than any trigram does.
    mine = (label == top) & scores.any(axis=1) & (own > UNLIKELY / 2 * length)
    n = int(length[mine].sum())
    if not n or own[mine].sum() / n < model["limit"][top] - SLACK * model["spread"][top] / np.sqrt(n):
        return 0.0
    return n / int(length.sum())


def viterbi(scores: np.ndarray, offsets: np.ndarray, switch: float = SWITCH) -> np.ndarray:
    """Best language of every word; ``offsets`` bounds the words of each text.  All texts advance together, word by word."""
    n, k = scores.shape
    lengths = np.diff(offsets)
    order = np.argsort(-lengths, kind="stable")
    base, lengths = offsets[:-1][order], lengths[order]
    active = np.searchsorted(-lengths, -np.arange(1, (lengths[0] if len(lengths) else 0) + 1), side="right")
    best = np.zeros((len(lengths), k))
    jumped, source = np.zeros((n, k), bool), np.zeros(n, np.int16)
    for t, m in enumerate(active):
        at = base[:m] + t
        if t:
            top = best[:m].argmax(axis=1)
            over = best[np.arange(m), top][:, None] - switch
            jump = over > best[:m]
            jumped[at], source[at] = jump, top
            best[:m] = np.where(jump, over, best[:m])
        best[:m] += scores[at]
    label = np.zeros(n, np.int16)
    state = best.argmax(axis=1)
    for t in range(len(active) - 1, -1, -1):
        m = active[t]
        at = base[:m] + t
        label[at] = state[:m]
        state[:m] = np.where(jumped[at, state[:m]], source[at], state[:m])
    return label


def _blocks(texts: list[str], size: int = 1 << 20) -> Iterator[list[str]]:
    block, held = [], 0
    for t in texts:
        block.append(t)
        held += len(t)
        if held >= size:
            yield block
            block, held = [], 0
    if block:
        yield block


def identify(docs: DataFrame, model: dict, spans: bool = False, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns, lang_pred and score of every document; with ``spans`` also the labelled stretches (code-point offsets)."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    schema = f"{kinds}, lang_pred string, score double" + (", spans array<struct<start: long, end: long, lang: string>>" if spans else "")
    span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("lang", pa.string())]))

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, model = Words(), shared.value
        langs = model["langs"]
        for b in batches:
            preds, scores, found = [], [], []
            for block in _blocks([t.as_py() or "" for t in b.column("__text")]):
                each = [word_scores(words, model, t) for t in block] if langs else [(np.empty(0),) * 3 for _ in block]
                offsets = np.concatenate(([0], np.cumsum([len(s) for s, _, _ in each]))).astype(np.int64)
                best = viterbi(np.concatenate([s for _, _, s in each]), offsets) if langs else np.empty(0, np.int16)
                for (starts, ends, s), lo, hi in zip(each, offsets[:-1], offsets[1:]):
                    mine = best[lo:hi]
                    if not len(mine):
                        preds.append(UND), scores.append(0.0), found.append([])
                        continue
                    letters = np.bincount(mine, weights=ends - starts, minlength=len(langs))
                    top = int(letters.argmax())
                    preds.append(langs[top]), scores.append(recognised(model, top, mine, ends - starts, s))
                    if spans:
                        change = np.flatnonzero(np.concatenate(([True], mine[1:] != mine[:-1])))
                        last = np.concatenate((change[1:], [len(mine)])) - 1
                        found.append([{"start": int(starts[i]), "end": int(ends[j]), "lang": langs[mine[i]]} for i, j in zip(change, last)])
            out = [*(b.column(c) for c in keep), pa.array(preds, pa.string()), pa.array(scores, pa.float64())]
            if spans:
                out.append(pa.array(found, span))
            yield pa.RecordBatch.from_arrays(out, [*keep, "lang_pred", "score", *["spans"] * spans])

    return docs.select(*keep, F.col("text").alias("__text")).mapInArrow(label, schema)


def op1_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = identify(docs, train(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
