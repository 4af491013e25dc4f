"""Language identification by unigram pieces over a fixed public vocabulary; a text's score sums over all segmentations of its words."""

from __future__ import annotations

import math
import os
import sys
import uuid
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.llm.shared import materialise, table
from meshagg.llm.token_output import TOKENIZERS
from meshagg.llm.tokens import mix
from meshagg.llm.toxicity import held_out

START = "▁"
#: Words a worker remembers, longest word that is scored together with others of its length, code points read at once.
CACHE, TOGETHER, STRETCH = 400_000, 40, 1 << 18
#: Keeps the forward sums of words of up to TOGETHER letters within doubles: each letter counts this many times its probability.
SCALE = 256.0
_BASE = np.uint64(0x9E3779B97F4A7C15)


@lru_cache(1)
def _letters() -> tuple[np.ndarray, np.ndarray]:
    """Of each code point: whether it is a letter (``str.isalpha``), and its lower-case form."""
    lower = np.arange(sys.maxunicode + 1, dtype=np.uint32)
    for c in range(sys.maxunicode + 1):
        small = chr(c).lower()
        if ord(small[0]) != c:
            lower[c] = ord(small[0])
    return np.fromiter((chr(c).isalpha() for c in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1), lower


def mixed(code):
    with np.errstate(over="ignore"):
        return mix(np.asarray(code, np.uint64) + np.uint64(0x51ED270B))


@lru_cache(1)
def _powers() -> np.ndarray:
    with np.errstate(over="ignore"):
        return np.cumprod(np.concatenate([[np.uint64(1)], np.full(1 << 12, _BASE)]), dtype=np.uint64)


class Runs:
    """Words, the runs of letters in lower case, of texts: ``first[i]:first[i + 1]`` are those of text i; ``hash`` tells them apart."""

    def __init__(self, texts: list[str | None]):
        alpha, lower = _letters()
        sizes = np.array([len(t) if t else 0 for t in texts], np.int64)
        text = "".join(t for t in texts if t)
        self.code = lower[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]
        letter = alpha[self.code]
        edge = np.concatenate([[0], np.cumsum(sizes)])
        n = len(letter)
        begins, ends = letter.copy(), letter.copy()
        begins[1:] &= ~letter[:-1]
        ends[:-1] &= ~letter[1:]
        inner = edge[(edge > 0) & (edge < n)]  # words don't run over the end of a text
        begins[inner] = letter[inner]
        ends[inner - 1] = letter[inner - 1]
        self.start, self.end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        self.first = np.searchsorted(self.start, edge)
        size = self.end - self.start
        if len(size):
            powers = _powers() if size.max() < 1 << 12 else np.cumprod(np.concatenate([[np.uint64(1)], np.full(int(size.max()), _BASE)]), dtype=np.uint64)
            place = np.zeros(n, np.int64)
            place[self.start[0] :] = np.arange(self.start[0], n) - np.repeat(self.start, np.diff(np.append(self.start, n)))
            with np.errstate(over="ignore"):
                value = mixed(self.code) * powers[np.minimum(place, len(powers) - 1)]
                value[~letter] = 0
                self.hash = mix(np.add.reduceat(value, self.start) + size.astype(np.uint64))
        else:
            self.hash = np.zeros(0, np.uint64)

    def word(self, i: int) -> str:
        return START + self.code[self.start[i] : self.end[i]].tobytes().decode("utf-32-le", "surrogatepass")


def _stretches(texts: list[str | None], most: int = STRETCH):
    """(first, last) of runs of texts with about ``most`` code points; a longer text is a run of its own."""
    first, held = 0, 0
    for i, t in enumerate(texts):
        n = len(t) if t else 0
        if held and held + n > most:
            yield first, i
            first, held = i, 0
        held += n
    if first < len(texts):
        yield first, len(texts)


def words_of(text: str | None) -> list[str]:
    """Runs of letters in lower case, marked at their start."""
    r = Runs([text])
    return [r.word(i) for i in range(len(r.start))]


def vocabulary(folder: str = TOKENIZERS, name: str = "piece_bpe_32k.model") -> list[str]:
    """Pieces of letters, with or without a start mark, of the fixed vocabulary."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=os.path.join(folder, name))
    pieces = {model.id_to_piece(i).lower() for i in range(model.get_piece_size())}
    return sorted(p for p in pieces if p and (p == START or p.removeprefix(START).isalpha()))


def _hash(codes: np.ndarray) -> np.ndarray:
    """Prefix fingerprints of rows of code points: column i is that of the first i."""
    out = np.zeros((codes.shape[0], codes.shape[1] + 1), np.uint64)
    with np.errstate(over="ignore"):
        for i in range(codes.shape[1]):
            out[:, i + 1] = out[:, i] * _BASE + codes[:, i]
    return out


class PieceModel:
    """Piece probabilities of each language. ``logs`` gives the log-probability of words, summed over all their segmentations.

    A letter that is no piece by itself can always be taken alone, with the probability ``floor``.
    """

    def __init__(self, languages: list[str], pieces: list[str], prob: np.ndarray, floor: np.ndarray):
        self.languages, self.floor, self.key = languages, floor, uuid.uuid4().hex
        self.longest = max(map(len, pieces), default=1)
        hashes = np.zeros(len(pieces), np.uint64)
        for size in {len(p) for p in pieces}:
            at = [i for i, p in enumerate(pieces) if len(p) == size]
            hashes[at] = _hash(mixed([[ord(c) for c in pieces[i]] for i in at]))[:, size]
        self.order = np.argsort(hashes)  # pieces by fingerprint
        self.hashes, self.prob = hashes[self.order], prob[self.order]

    def spans(self, words: list[str]):
        """For words of one length: (words, end, size, piece) of every place where a piece lies; unknown single letters have piece -1."""
        size = len(words[0])
        codes = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(words), size)
        prefix = _hash(mixed(codes))
        power = np.uint64(1)
        found: list[tuple] = []
        with np.errstate(over="ignore"):
            for k in range(1, min(self.longest, size) + 1):
                power = power * _BASE
                piece = prefix[:, k:] - prefix[:, :-k] * power
                at = np.minimum(np.searchsorted(self.hashes, piece), max(0, len(self.hashes) - 1))
                known = self.hashes[at] == piece if len(self.hashes) else np.zeros(piece.shape, bool)
                for i in range(k, size + 1):
                    rows = np.flatnonzero(known[:, i - k])
                    if len(rows):
                        found.append((rows, i, k, at[rows, i - k]))
                    if k == 1 and len(rows) < len(words):
                        rows = np.flatnonzero(~known[:, i - 1])
                        found.append((rows, i, 1, np.full(len(rows), -1)))
        return sorted(found, key=lambda x: x[1])

    def _of(self, piece: np.ndarray) -> np.ndarray:
        return np.where((piece >= 0)[:, None], self.prob[np.maximum(piece, 0)], self.floor[None, :]) if len(self.prob) else np.broadcast_to(self.floor, (len(piece), len(self.floor)))

    def forward(self, words: list[str], spans) -> np.ndarray:
        """What all segmentations of the first i letters add up to, times SCALE ** i: what ends at i is what ends at i - k times the piece in between."""
        alpha = np.zeros((len(words[0]) + 1, len(words), len(self.languages)))
        alpha[0] = 1
        for rows, i, k, piece in spans:
            alpha[i, rows] += alpha[i - k, rows] * self._of(piece) * SCALE**k
        return alpha

    def _long(self, word: str) -> np.ndarray:
        """Log-probability of a single long word; sums are brought back to 1 at each letter."""
        at: dict[int, list[tuple[int, np.ndarray]]] = {}
        for _, i, k, piece in self.spans([word]):
            at.setdefault(i, []).append((k, self._of(piece)[0]))
        last = np.zeros((self.longest + 1, len(self.languages)))
        last[0] = 1  # last[k]: sum of the segmentations that end k letters before, over exp(logs)
        logs = np.zeros(len(self.languages))
        for i in range(1, len(word) + 1):
            now = np.sum([last[k - 1] * p for k, p in at[i]], 0)
            last[1:] = last[:-1] / now
            last[0] = 1
            logs += np.log(now)
        return logs

    def logs(self, words: list[str]) -> np.ndarray:
        out = np.zeros((len(words), len(self.languages)))
        by: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            by.setdefault(len(w), []).append(i)
        for size, rows in by.items():
            if size > TOGETHER:
                for i in rows:
                    out[i] = self._long(words[i])
            else:
                step = max(1, 4_000_000 // ((size + 1) * max(1, len(self.languages))))  # bounds the sums held at once
                for part in (rows[a : a + step] for a in range(0, len(rows), step)):
                    own = [words[i] for i in part]
                    out[part] = np.log(self.forward(own, self.spans(own))[size]) - size * math.log(SCALE)
        return out

    def expected(self, words: list[str], counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(of each piece, of each language: how often it is used in ``counts`` of the words, in expectation over their segmentations; the same for unknown letters).

        Words of more than TOGETHER letters are left to the smoothing.
        """
        use, other = np.zeros((len(self.hashes), len(self.languages))), np.zeros(len(self.languages))
        by: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            by.setdefault(len(w), []).append(i)
        for size, at in by.items():
            if size > TOGETHER:
                continue
            own = [words[i] for i in at]
            spans = self.spans(own)
            alpha, beta = self.forward(own, spans), np.zeros((size + 1, len(own), len(self.languages)))
            beta[size] = 1
            for rows, i, k, piece in reversed(spans):
                beta[i - k, rows] += beta[i, rows] * self._of(piece) * SCALE**k
            weight = counts[at] / alpha[size]
            for rows, i, k, piece in spans:
                share = alpha[i - k, rows] * self._of(piece) * SCALE**k * beta[i, rows] * weight[rows]
                known = piece >= 0
                np.add.at(use, piece[known], share[known])
                other += share[~known].sum(0)
        return use, other


_known: dict[str, tuple[np.ndarray, np.ndarray]] = {}


def _classify(model: PieceModel, texts: list[str | None]) -> tuple[list[str], list[float]]:
    langs, scores = [], []
    for first, last in _stretches(texts):
        r = Runs(texts[first:last])
        known, logs = _known.get(model.key, (np.zeros(0, np.uint64), np.zeros((0, len(model.languages)))))
        own, where, back = np.unique(r.hash, return_index=True, return_inverse=True)
        at = np.minimum(np.searchsorted(known, own), max(0, len(known) - 1))
        fresh = known[at] != own if len(known) else np.ones(len(own), bool)
        if fresh.any():
            new = model.logs([r.word(int(i)) for i in where[fresh]])
            if len(known) + len(new) > CACHE:
                known, logs = known[:0], logs[:0]
                if not fresh.all():
                    new, fresh = model.logs([r.word(int(i)) for i in where]), np.ones(len(own), bool)
            order = np.argsort(merged := np.concatenate([known, own[fresh]]))
            known, logs = merged[order], np.concatenate([logs, new])[order]
            _known.clear()
            _known[model.key] = known, logs
            at = np.searchsorted(known, own)
        n = np.diff(r.first)
        total = np.zeros((last - first, len(model.languages)))
        if len(r.hash) and model.languages:
            full = n > 0
            total[full] = np.add.reduceat(logs[at][back], r.first[:-1][full])
        for some, t in zip((n > 0).tolist(), total, strict=True):
            if some and model.languages:
                langs.append(model.languages[int(t.argmax())])
                scores.append(float(1 / np.exp(t - t.max()).sum()))
            else:
                langs.append("und")
                scores.append(0.0)
    return langs, scores


def _word_counts(batches):
    for batch in batches:
        lang = batch.column("lang").to_pylist()
        texts = batch.column("text").to_pylist()
        for name in sorted(set(lang)):
            own = [t for t, x in zip(texts, lang, strict=True) if x == name]
            for first, last in _stretches(own):
                r = Runs(own[first:last])
                _, where, n = np.unique(r.hash, return_index=True, return_counts=True)
                yield pa.record_batch([pa.array([name] * len(n), pa.string()), pa.array([r.word(int(i)) for i in where], pa.string()), pa.array(n, pa.int64())], names=["lang", "word", "n"])


def _expected(model: PieceModel):
    """Rows (piece, counts by language) out of rows (word, counts by language); piece -1 stands for unknown letters."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 20_000):
                part = batch.slice(at, 20_000)
                counts = np.array(part.column("counts").to_pylist(), float)
                use, other = model.expected(part.column("word").to_pylist(), counts)
                rows = np.flatnonzero(use.sum(1) > 0)
                ids = np.append(model.order[rows], -1)
                yield pa.record_batch([pa.array(np.repeat(ids, len(other)).astype(np.int64)), pa.array(np.tile(np.arange(len(other)), len(ids)).astype(np.int64)), pa.array(np.concatenate([use[rows].ravel(), other]))], names=["piece", "nth", "n"])

    return run


def learn_languages(docs: DataFrame, rows_a_language: int = 800, smooth: float = 0.5, rounds: int = 3, folder: str = TOKENIZERS) -> PieceModel:
    """Fit piece probabilities to about ``rows_a_language`` rows of each language that aren't held out, taken by a hash of their ids.

    Probabilities start alike for all pieces of a length, less for each letter, and are fitted by ``rounds`` of expectation
    maximisation: a piece counts as often as the segmentations of the words use it in expectation, and counts are smoothed.
    The rounds run over a table of the words and how often each language has them; what reaches the driver is a number
    for each language and piece.
    """
    pieces = vocabulary(folder)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text")).where("lang is not null and text is not null").where(~held_out())
    have = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # a row a language
    languages = sorted(have)
    if not languages:
        return PieceModel([], [], np.zeros((0, 0)), np.zeros(0))
    share = F.create_map(*[x for lang in languages for x in (F.lit(lang), F.lit(min(1.0, rows_a_language / have[lang])))])
    taken = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < share[F.col("lang")] * 1_000_000)
    counts = taken.select("lang", "text").mapInArrow(_word_counts, "lang string, word string, n long")
    counts = counts.groupBy("word").agg(F.array(*[F.coalesce(F.sum(F.when(F.col("lang") == x, F.col("n"))), F.lit(0)).cast("double") for x in languages]).alias("counts"))
    counts = materialise(counts, "words")
    size = np.array([len(p) for p in pieces], float)
    prior = 30.0 ** -np.minimum(size, 8)
    prob = np.repeat((prior / prior.sum())[:, None], len(languages), 1)
    model = PieceModel(languages, pieces, prob, np.full(len(languages), 1e-6))
    for _ in range(rounds):
        seen = counts.mapInArrow(_expected(model), "piece long, nth long, n double").groupBy("piece", "nth").agg(F.sum("n").alias("n")).collect()  # languages x vocabulary at most
        use, other = np.zeros((len(pieces), len(languages))), np.zeros(len(languages))
        for r in seen:
            if r.piece < 0:
                other[r.nth] = r.n
            else:
                use[r.piece, r.nth] = r.n
        total = use.sum(0) + other + smooth * (len(pieces) + 1)
        model = PieceModel(languages, pieces, (use + smooth) / total, smooth / total)
    return model


def predict_languages(docs: DataFrame, model: PieceModel) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``(doc_id, held_out, lang_pred, score)`` for every row; ``score`` is the language's share of the likelihoods.

    Words are whole, whatever their length: texts without spaces are one word. Null texts and texts without a letter
    (``str.isalpha``) get ``und`` and 0, as do all texts where no language was learned. Of equal likelihoods the first
    language by name wins. Rows are taken as they come, repeated and null ids too; further columns are ignored; an empty
    table gives no rows.
    """

    def run(batches):
        for batch in batches:
            langs, scores = _classify(model, batch.column("text").to_pylist())
            yield pa.record_batch([batch.column("doc_id"), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "lang_pred", "score"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    found = rows.mapInArrow(run, "doc_id long, lang_pred string, score double")
    return found.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "lang_pred", "score")


def op5_languages(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict_languages(docs, learn_languages(docs))
