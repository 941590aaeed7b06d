"""Language identification: script ranges narrow the candidates, then Viterbi over per-word scores labels spans.

A word's score in a language is the sum of log-probabilities of its character trigrams (hashed, smoothed, counted on a documented
sample of labelled documents).  Languages that never use the word's script are ruled out.  Changing language costs a fixed
penalty.  A text gets the language that labels most of its letters; the score is the share of its letters so labelled.

Before the exact dynamic programme runs, an exact test sorts out texts of one language: if no other language gains more than the
penalty on any stretch over the best single language, the best path never switches.

Defined results: null texts and texts without a letter (combining marks and variation selectors are none) are ``und`` with score 0; ties go to the first language by name; texts
whose every script is unknown take the most likely language by trigrams alone; an empty training set makes everything ``und``.
"""

from __future__ import annotations

import sys
import unicodedata
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import boxed, id_crc_mod, table

BUCKETS = 1 << 16
PENALTY = 12.0
RULED_OUT = -1e4
#: Labelled documents a language at most, on average, in training; whole texts are used.
TRAIN_DOCS = 3000
SLICE = 2_000_000  # characters handled at once
#: Ranges of scripts, first code point of each; fixed values of the Unicode standard, coarse on purpose.
SCRIPTS = [(0x0000, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "armenian"), (0x0590, "hebrew"), (0x0600, "arabic"), (0x0780, "other"), (0x0900, "indic"), (0x0E00, "thai"), (0x0E80, "other"), (0x10A0, "georgian"), (0x1100, "hangul"), (0x1200, "other"), (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x3040, "kana"), (0x3100, "other"), (0x3400, "han"), (0xA000, "other"), (0xAC00, "hangul"), (0xD7B0, "other"), (0xF900, "han"), (0xFB00, "latin"), (0xFB1D, "hebrew"), (0xFB50, "arabic"), (0xFE00, "other"), (0xFF21, "latin"), (0xFF66, "kana"), (0xFFA0, "other"), (0x20000, "han"), (0x32000, "other")]
SCRIPT_NAMES = sorted({s for _, s in SCRIPTS})


@lru_cache(1)
def char_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each code point: its lower case (0: neither letter nor combining mark), its script's number, and whether it is a letter."""
    low, alpha = np.zeros(sys.maxunicode + 2, np.uint32), np.zeros(sys.maxunicode + 2, bool)
    for c in range(sys.maxunicode + 1):
        ch = chr(c)
        alpha[c] = ch.isalpha()
        if alpha[c] or (c > 0x300 and unicodedata.category(ch)[0] == "M"):
            small = ch.lower()
            low[c] = ord(small) if len(small) == 1 else c
    starts = np.array([a for a, _ in SCRIPTS])
    numbers = np.array([SCRIPT_NAMES.index(s) for _, s in SCRIPTS], np.uint8)
    return low, numbers[np.searchsorted(starts, np.arange(len(low)), "right") - 1], alpha


def cut_words(texts: list[str]):
    """Code points of all texts -> trigram buckets of all words' characters, words as ranges over them, and each word's text and script.

    A word is a run of letters and combining marks with at least one letter; its first letter tells its script.
    """
    low, script, alpha = char_tables()
    lengths = np.fromiter(map(len, texts), np.int64, len(texts)) + 1
    flat = np.frombuffer("\0".join([*texts, ""]).encode("utf-32-le", "surrogatepass"), "<u4")
    c = low[flat]
    prev = np.concatenate(([np.uint32(0)], c[:-1]))
    nxt = np.concatenate((c[1:], [np.uint32(0)]))
    at = np.flatnonzero(c > 0)
    letter = np.flatnonzero(alpha[flat[at]])  # in characters kept so far
    first = np.flatnonzero(prev[at] == 0)
    lead = np.searchsorted(letter, first)  # each run's first letter, if it has one
    real = lead < np.searchsorted(letter, np.append(first[1:], len(at)))
    if not real.all():
        at = at[np.repeat(real, np.diff(np.append(first, len(at))))]
        letter = np.flatnonzero(alpha[flat[at]])
        first = np.flatnonzero(prev[at] == 0)
        lead = np.searchsorted(letter, first)
    h = prev[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + c[at].astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F) + nxt[at].astype(np.uint64) * np.uint64(0x165667B19E3779F9)
    bucket = ((h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(48)).astype(np.int64)
    owner = np.searchsorted(np.cumsum(lengths), at[first], "right")
    return bucket, first, owner, script[flat[at[letter[lead]]]]


def count_buckets(docs: DataFrame) -> DataFrame:
    """(lang, text) -> (lang, kind, bucket, n): trigrams (kind 0) and words by script (kind 1), summed over all rows."""

    def run(batches):
        for b in batches:
            langs, texts = b.column("lang").to_pylist(), [t or "" for t in b.column("text").to_pylist()]
            for lang in sorted(set(langs)):
                mine, total, scripts = [t for a, t in zip(langs, texts) if a == lang], np.zeros(BUCKETS, np.int64), np.zeros(len(SCRIPT_NAMES), np.int64)
                for part in slices(mine):
                    bucket, first, _, script = cut_words(part)
                    total += np.bincount(bucket, minlength=BUCKETS)
                    scripts += np.bincount(script, minlength=len(SCRIPT_NAMES))
                for kind, counts in ((0, total), (1, scripts)):
                    some = np.flatnonzero(counts)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(some), pa.string()), pa.array([kind] * len(some), pa.int32()), pa.array(some.astype(np.int32)), pa.array(counts[some])], names=["lang", "kind", "bucket", "n"])

    return docs.select("lang", "text").mapInArrow(run, "lang string, kind int, bucket int, n long").groupBy("lang", "kind", "bucket").agg(F.sum("n").alias("n"))


def slices(texts: list[str]):
    part, size = [], 0
    for t in texts:
        if part and size + len(t) > SLICE:
            yield part
            part, size = [], 0
        part.append(t)
        size += len(t)
    if part:
        yield part


class Model:
    def __init__(self, langs: list[str], scores: np.ndarray, allowed: np.ndarray, penalty: float = PENALTY):
        self.langs, self.scores, self.allowed, self.penalty = langs, scores.astype(np.float32), allowed, penalty

    def word_scores(self, bucket, first, script) -> np.ndarray:
        s = np.stack([np.add.reduceat(self.scores[:, k][bucket], first) for k in range(len(self.langs))], axis=1).astype(np.float64)
        ok = self.allowed[script]
        return np.where(ok | ~ok.any(axis=1, keepdims=True), s, s + RULED_OUT)

    def label(self, texts: list[str], strict: bool = False) -> list[tuple[str, float, list[tuple[int, int, str]]]]:
        """For each text: language, score, and spans (first word, end, language); ``strict``: ``und`` if no word is in a script of any language."""
        none = ("und", 0.0, [])
        if not self.langs:
            return [none] * len(texts)
        bucket, first, owner, script = cut_words(texts)
        if not len(first):
            return [none] * len(texts)
        s = self.word_scores(bucket, first, script)
        size = np.diff(np.append(first, len(bucket)))
        starts = np.flatnonzero(np.concatenate(([True], owner[1:] != owner[:-1])))
        ends = np.append(starts[1:], len(owner))
        best = np.add.reduceat(s, starts, axis=0).argmax(axis=1)
        # the largest gain of any stretch in another language over the best single one
        doc = np.repeat(np.arange(len(starts)), ends - starts)
        gain = s - s[np.arange(len(s)), best[doc]][:, None]
        reach = 2.0 * (np.abs(gain).sum(axis=0).max() + 1.0) / max(1, len(starts)) + np.abs(np.add.reduceat(np.abs(gain), starts, axis=0)).max() + 1.0
        run = np.cumsum(gain, axis=0)
        base = np.repeat(run[starts] - gain[starts], ends - starts, axis=0)
        run -= base
        lowered = np.vstack([run - gain]) - (doc * reach)[:, None]
        top = np.maximum.reduceat(run - (np.minimum.accumulate(lowered, axis=0) + (doc * reach)[:, None]), starts, axis=0).max(axis=1)
        out = [none] * len(texts)
        known = np.logical_or.reduceat(self.allowed[script].any(axis=1), starts)
        for k in range(len(starts)):
            a, b, text = starts[k], ends[k], owner[starts[k]]
            if strict and not known[k]:
                continue
            if top[k] <= self.penalty:
                out[text] = (self.langs[best[k]], 1.0, [(0, int(b - a), self.langs[best[k]])])
            else:
                path = self.viterbi(s[a:b])
                letters = np.bincount(path, size[a:b], len(self.langs))
                won = int(letters.argmax())
                cut = np.flatnonzero(np.diff(path)) + 1
                spans = [(int(x), int(y), self.langs[path[x]]) for x, y in zip([0, *cut], [*cut, len(path)])]
                out[text] = (self.langs[won], float(letters[won] / letters.sum()), spans)
        return out

    def viterbi(self, s: np.ndarray) -> np.ndarray:
        """Best labels of a word sequence; leaving a language costs the penalty, whichever comes next."""
        n = len(s)
        come = np.empty(s.shape, np.int16)
        rows, pen, langs = s.tolist(), self.penalty, range(s.shape[1])
        v = rows[0]
        for t in range(1, n):
            top = max(v)
            lead = v.index(top)
            floor = top - pen
            came = come[t]
            nxt = rows[t]
            for k in langs:
                if v[k] >= floor:
                    nxt[k] += v[k]
                    came[k] = k
                else:
                    nxt[k] += floor
                    came[k] = lead
            v = nxt
        path = np.empty(n, np.int64)
        path[-1] = v.index(max(v))
        for t in range(n - 1, 0, -1):
            path[t - 1] = come[t, path[t]]
        return path


def train(labelled: DataFrame, per_lang: int = TRAIN_DOCS, penalty: float = PENALTY) -> Model:
    """labelled(lang, text, doc_id): a hash sample of about ``per_lang`` documents a language; only counts reach the driver."""
    counts = {r.lang: r.n for r in labelled.where("lang is not null").groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return Model([], np.zeros((BUCKETS, 0)), np.zeros((len(SCRIPT_NAMES), 0), bool))
    langs = sorted(counts)
    share = F.coalesce(*[F.when(F.col("lang") == k, F.lit(min(1.0, per_lang / n))) for k, n in counts.items()])
    chosen = labelled.where("lang is not null").where(F.pmod(F.xxhash64("doc_id", F.lit(8)), F.lit(1_000_000)) < share * 1_000_000)
    grams, scripts = np.zeros((BUCKETS, len(langs))), np.zeros((len(SCRIPT_NAMES), len(langs)))
    # at most BUCKETS rows a language, whatever the corpus: the model itself
    found = count_buckets(chosen).toPandas()
    own = found.lang.map({k: i for i, k in enumerate(langs)}).to_numpy(np.int64)
    for kind, into in ((0, grams), (1, scripts)):
        some = (found.kind == kind).to_numpy()
        into[found.bucket.to_numpy(np.int64)[some], own[some]] = found.n.to_numpy()[some]
    total = grams.sum(axis=0)
    scores = np.log((grams + 0.5 * (grams.sum(axis=1, keepdims=True) + 1) / (total.sum() + BUCKETS) * 1000) / (total + 500 * (1 + BUCKETS / (total.sum() + BUCKETS))))
    return Model(langs, scores, scripts > 0.01 * scripts.sum(axis=0), penalty)


LABEL = T.StructType([T.StructField("lang", T.StringType()), T.StructField("score", T.DoubleType())])


def with_language(docs: DataFrame, model: Model, text: str = "text", into: str = "_language", strict: bool = False) -> DataFrame:
    """Add a struct column (lang, score); no shuffle."""
    given = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf(LABEL)
    def label(col: pd.Series) -> pd.DataFrame:
        rows = [x[:2] for part in slices([t or "" for t in col]) for x in given.value.label(part, strict)]
        return pd.DataFrame(rows, columns=["lang", "score"])

    return docs.withColumn(into, label.asNondeterministic()(F.col(text)))


def reject_unidentified(docs: DataFrame) -> DataFrame:
    """Drop documents without a letter and those of which no word is in a script that a labelled language uses; keep all others as they are."""
    model = train(docs.where(id_crc_mod("doc_id", 5) != 0).select("doc_id", "lang", "text"))
    return with_language(boxed(docs), model, "_row.text", strict=True).where("_language.lang <> 'und'").select("_row.*")


def op8_language_id(spark, sf_dir: str) -> DataFrame:
    """The language of every document; null and letterless texts are ``und`` with score 0, null ids count as the empty text in the split."""
    docs = table(spark, sf_dir, "documents")
    model = train(docs.where(id_crc_mod("doc_id", 5) != 0).select("doc_id", "lang", "text"))
    out = with_language(docs.select("doc_id", "text"), model)
    return out.select("doc_id", (id_crc_mod("doc_id", 5) == 0).alias("held_out"), F.col("_language.lang").alias("lang_pred"), F.col("_language.score").alias("score"))
