"""Toxicity by a weighted lexicon: folded text, one Aho-Corasick pass, scores normalised by length, exception phrases."""

from __future__ import annotations

import math
import re
import unicodedata
from functools import lru_cache

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.llm.shared import table

# Letters of other scripts that look like Latin ones, and digits or signs used for letters.
LOOKALIKES = {x[0]: x[1] for x in "аa вb еe зz иn іi їi кk мm нh оo рp сc тt уy хx ѕs јj ԁd ԛq ԝw αa βb γy εe ηn ιi κk μu νv οo ρp τt υu χx ωw ɑa ɡg ıi".split()}
DIGITS = dict(zip("0134578", "oieastb", strict=True))
SIGNS = dict(zip("@$!€", "asie", strict=True))
_TABLE = 0x20000
_SPACE, _DIGIT, _SIGN = 32, 1 << 24, 1 << 25


@lru_cache(1)
def _folding() -> np.ndarray:
    """Folded letter of each code point below 0x20000 (compatibility forms, accents and case removed); digits and signs are flagged, all else is a space."""
    out = np.full(_TABLE, _SPACE, np.uint32)
    for c in range(_TABLE):
        ch = chr(c)
        if ch in DIGITS:
            out[c] = ord(DIGITS[ch]) | _DIGIT
        elif ch in SIGNS:
            out[c] = ord(SIGNS[ch]) | _SIGN
        elif ch.isalpha():
            low = unicodedata.normalize("NFKD", ch.lower())[0].lower()[0]
            low = LOOKALIKES.get(low, low)
            out[c] = ord(low) if low.isalpha() else _SPACE
        elif unicodedata.category(ch)[0] == "M":
            out[c] = 0
    return out


def fold(text: str) -> str:
    """Letters folded, everything else one space each; combining marks vanish; a space at either end.

    A digit counts as its letter beside a letter, a sign between two letters.
    """
    code = np.frombuffer(f" {text} ".encode("utf-32-le", "replace"), np.uint32)
    x = _folding()[np.minimum(code, _TABLE - 1)]
    x = x[x != 0]
    base = x & np.uint32(0xFFFFFF)
    letter = x == base
    letter &= base != _SPACE
    left, right = np.zeros(len(x), bool), np.zeros(len(x), bool)
    left[1:], right[:-1] = letter[:-1], letter[1:]
    keep = letter | (((x & _DIGIT) != 0) & (left | right)) | (((x & _SIGN) != 0) & left & right)
    return np.where(keep, base, np.uint32(_SPACE)).astype("<u4").tobytes().decode("utf-32-le")


class Lexicon:
    """Entries ``word`` or ``prefix*`` with weights, and phrases within which entries don't count. Keys are folded as texts are."""

    def __init__(self, weights: dict[str, float], exceptions: tuple[str, ...] = (), curve: tuple[float, float, float] = (-4.0, 1.0, 1.0)):
        self.weights, self.exceptions, self.curve, self._machine = weights, exceptions, curve, None

    def __getstate__(self) -> dict:
        return {**self.__dict__, "_machine": None}

    @property
    def machine(self) -> ahocorasick.Automaton:
        if self._machine is None:
            self._machine = ahocorasick.Automaton()
            for entry, weight in self.weights.items():
                key = " ".join(fold(entry.rstrip("*")).split())
                key = f" {key}" if entry.endswith("*") else f" {key} "
                if key.strip():
                    self._machine.add_word(key, (weight, len(key)))
            for phrase in self.exceptions:
                if key := " ".join(fold(phrase).split()):
                    self._machine.add_word(f" {key} ", (None, len(key) + 2))
            if len(self._machine):
                self._machine.make_automaton()
        return self._machine

    def measure(self, text: str) -> tuple[float, int]:
        """(sum of the weights that count, words)."""
        folded = fold(text)
        words = len(folded.split())
        if not len(self.machine):
            return 0.0, words
        folded = re.sub("  +", " ", folded) if self.exceptions else folded
        hits, free = [], []
        for end, (weight, size) in self.machine.iter(folded):
            (free if weight is None else hits).append((end - size + 1, end, weight))
        return sum(w for a, b, w in hits if not any(x <= a and b <= y for x, y, _ in free)), words

    def score(self, total: float, words: int) -> float:
        bias, mass, density = self.curve
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, bias + mass * math.log1p(total) + density * math.log1p(100 * total / max(1, words))))))


def held_out(key: str = "doc_id") -> Column:
    return F.crc32(F.col(key).cast("string").cast("binary")) % 4 == 2


def _slices(batches, rows: int = 1000, most: int = 1 << 18):
    """Batches of a bounded number of rows and bytes of text (a longer text alone), which bound the counts that a worker holds."""
    for batch in batches:
        size = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_pylist()
        at = held = 0
        for i, n in enumerate(size):
            if i > at and (i - at == rows or held + n > most):
                yield batch.slice(at, i - at)
                at, held = i, 0
            held += n
        if at < len(size):
            yield batch.slice(at)


def _features(batches):
    for batch in _slices(batches):
        seen: dict[tuple[str, int], list[int]] = {}
        for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist(), strict=True):
            last, own = "", set()
            for word in fold(text or "").split():
                if 3 <= len(word) <= 40:
                    before = hash_of(last)
                    own.add((word, before))
                    own.update((f"{word[:n]}*", before) for n in range(4, min(8, len(word))))
                last = word
            for key in own:
                seen.setdefault(key, [0, 0])[toxic] += 1
        keys = list(seen)
        yield pa.record_batch([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int64()), pa.array([seen[k][0] for k in keys], pa.int64()), pa.array([seen[k][1] for k in keys], pa.int64())], names=["entry", "before", "clean", "toxic"])


def hash_of(word: str) -> int:
    import zlib

    return zlib.crc32(word.encode())


def _phrases(weights: dict[str, float]):
    """Two and three words around each word that an entry hits, by the words next to them."""

    def run(batches):
        for batch in _slices(batches):
            seen: dict[tuple[str, int], list[int]] = {}
            for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist(), strict=True):
                words, own = fold(text or "").split(), set()
                for i, word in enumerate(words):
                    if word in weights or any(f"{word[:n]}*" in weights for n in range(4, min(8, len(word)))):
                        for lo, hi in ((i - 1, i + 1), (i, i + 2), (i - 1, i + 2)):
                            if lo >= 0 and hi <= len(words):
                                own.add((" ".join(words[lo:hi]), hash_of(" ".join([*words[max(0, lo - 1) : lo], "", *words[hi : hi + 1]]))))
                for key in own:
                    seen.setdefault(key, [0, 0])[toxic] += 1
            keys = list(seen)
            yield pa.record_batch([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int64()), pa.array([seen[k][0] for k in keys], pa.int64()), pa.array([seen[k][1] for k in keys], pa.int64())], names=["phrase", "around", "clean", "toxic"])

    return run


def _learn_exceptions(rows: DataFrame, weights: dict[str, float], least: int, most: int) -> tuple[str, ...]:
    """Phrases around entries that clean rows hold between enough different words and toxic rows never; those within which a shorter one lies are left out."""
    seen = rows.select("text", "toxic").mapInArrow(_phrases(weights), "phrase string, around long, clean long, toxic long").groupBy("phrase", "around").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    seen = seen.groupBy("phrase").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"), F.count("*").alias("contexts")).where((F.col("toxic") == 0) & (F.col("contexts") >= least))
    found = {r.phrase for r in seen.orderBy(F.desc("clean"), "phrase").limit(most).collect()}
    return tuple(sorted(p for p in found if len(w := p.split()) < 3 or not {" ".join(w[:2]), " ".join(w[1:])} & found))


def _measure(lexicon: Lexicon, *keep: str):
    def run(batches):
        for batch in batches:
            got = [lexicon.measure(t or "") for t in batch.column("text").to_pylist()]
            cols = [batch.column(k) for k in keep]
            yield pa.record_batch([*cols, pa.array([x[0] for x in got], pa.float64()), pa.array([x[1] for x in got], pa.int64()), pa.array([lexicon.score(*x) for x in got], pa.float64())], names=[*keep, "total", "words", "score"])

    return run


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 30) -> np.ndarray:
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        w = w - np.linalg.solve(h, x.T @ (p - y) + ridge * w)
    return w


def learn_lexicon(docs: DataFrame, labels: DataFrame, sample: int = 6000, least_share: float = 0.002, least_contexts: int = 4, precision: float = 0.95, most_entries: int = 20000, exceptions: tuple[str, ...] = ()) -> Lexicon:
    """Learn entries and weights from at most ``sample`` toxic and twice as many clean labelled rows that aren't held out.

    An entry is a word or the first 4 to 7 letters of one. It must occur in enough of the toxic texts, after enough
    different words (so that copied passages don't pass for many texts), and hardly in clean ones; its weight is the
    log-odds. Longer entries under an accepted prefix are left out. Which rows are taken depends on their ids alone.
    Phrases around entries that only clean rows hold are learned as exceptions, beside those given.
    """
    want = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "toxic").where("toxic in (0, 1)").where(~held_out()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    part = [want.where(F.col("toxic") == t).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n) for t, n in ((1, sample), (0, 2 * sample))]
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(part[0].union(part[1])), "doc_id")  # 3 * sample rows of two numbers
    size = {r.toxic: r.n for r in rows.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    toxic, clean = size.get(1, 0), size.get(0, 0)
    if not toxic or not clean:
        return Lexicon({}, exceptions)
    seen = rows.select("text", "toxic").mapInArrow(_features, "entry string, before long, clean long, toxic long").groupBy("entry", "before").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    seen = seen.groupBy("entry").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"), F.count_if(F.col("toxic") > 0).alias("contexts"))
    sure = (F.col("toxic") / toxic) / (F.col("toxic") / toxic + F.col("clean") / clean)
    seen = seen.where((F.col("toxic") >= max(3, least_share * toxic)) & (F.col("contexts") >= least_contexts) & (sure >= precision))
    found = seen.orderBy(F.desc("toxic"), "entry").limit(most_entries).collect()
    weights: dict[str, float] = {}
    for r in sorted(found, key=lambda r: (len(r.entry.rstrip("*")), r.entry)):
        if not any(f"{r.entry[:n]}*" in weights for n in range(4, len(r.entry))):
            weights[r.entry] = math.log((r.toxic + 0.5) / (toxic + 1)) - math.log((r.clean + 0.5) / (clean + 1))
    if weights:
        exceptions = (*exceptions, *_learn_exceptions(rows, weights, least_contexts, most_entries))
    lexicon = Lexicon(weights, exceptions)
    fit = rows.mapInArrow(_measure(lexicon, "toxic"), "toxic int, total double, words long, score double").collect()  # 3 * sample rows of four numbers
    x = np.array([[1, math.log1p(r.total), math.log1p(100 * r.total / max(1, r.words))] for r in fit])
    lexicon.curve = tuple(map(float, _logistic(x, np.array([r.toxic for r in fit], float))))
    return lexicon


def score_toxicity(docs: DataFrame, lexicon: Lexicon, threshold: float = 0.3) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``(doc_id, held_out, score, predicted)`` for every row; null and empty texts score as texts without hits. Further columns are ignored; a null doc_id stays."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_measure(lexicon, "doc_id"), "doc_id long, total double, words long, score double")
    return rows.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, lexicon: Lexicon, threshold: float = 0.3) -> DataFrame:
    """The rows of ``docs`` whose text scores below the threshold, with their columns as they are."""
    kind = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)

    def run(batches):
        for batch in batches:
            keep = [lexicon.score(*lexicon.measure(t or "")) < threshold for t in batch.column("text").to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, kind)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score_toxicity(docs, learn_lexicon(docs, table(spark, sf_dir, "labels")))
