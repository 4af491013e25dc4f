"""Substring deduplication: recurring phrases are confirmed, compiled into sharded Aho-Corasick automata, and every occurrence is located.

Documents are stored once in chunks of a few megabytes. Each window of ``span`` words has one anchor, the phrase of
``span // 4`` words in it with the least fingerprint, so equal windows have equal anchors. Every chunk sends the words of
its anchors, once each, to the task of their fingerprint range; there phrases that occur twice anywhere are confirmed,
word by word, and sent back to the chunks that hold them. What a chunk gets is its shard of the phrases: it compiles them
into an automaton, through which all its documents are streamed. Windows whose anchor the automaton located, and no
others, are compared across chunks by 96-bit fingerprints. A passage shared by a third of all documents costs a chunk one
entry a phrase, and no task sees more than a range of fingerprints or one chunk.
"""

from __future__ import annotations

import uuid
from collections import Counter

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.llm.shared import materialise, scratch_path, table
from meshagg.llm.tokens import Words, grams, mix

CHUNK, RANGE = 4 << 20, 8 << 20
#: Kinds of blocks: phrases as texts, fingerprints of windows, and where a chunk's located windows start.
PHRASES, WINDOWS, PLACES = 0, 1, 2
_BLOCK = pa.schema([("part", pa.int32()), ("chunk", pa.int64()), ("kind", pa.int32()), ("body", pa.binary()), ("extra", pa.binary())])
_BLOCK_DDL = "part int, chunk long, kind int, body binary, extra binary"
_SPANS = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))
_OUT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept", pa.string()), ("removed", _SPANS)])
_OUT_DDL = "doc_id long, n_words long, n_removed long, kept string, removed array<struct<first: bigint, last: bigint>>"


def _number(chunk: int):
    """Give consecutive rows a chunk number; a chunk holds about ``chunk`` bytes, a longer text is alone in its own."""

    def run(batches):
        at, held = TaskContext.get().partitionId() << 32, 0
        for batch in batches:
            size = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy()
            numbers = np.empty(len(size), np.int64)
            for i, n in enumerate(size.tolist()):
                if held and held + n > chunk:
                    at, held = at + 1, 0
                held += n
                numbers[i] = at
            yield pa.record_batch([pa.array(numbers), batch.column("doc_id"), batch.column("text")], names=["chunk", "doc_id", "text"])

    return run


class Chunk:
    """Words of a chunk's texts and, of each window, its anchor."""

    def __init__(self, texts: pa.Array, span: int):
        texts = texts.fill_null("").cast(pa.large_string())
        raw = texts.buffers()
        offsets = np.frombuffer(raw[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
        data = np.frombuffer(raw[2], np.uint8)[offsets[0] : offsets[-1]] if raw[2] is not None and offsets[-1] > offsets[0] else np.zeros(0, np.uint8)
        self.words = w = Words(data, offsets - offsets[0], lower=False)
        self.span, self.phrase = span, max(1, span // 4)
        n = np.diff(w.first)
        self.doc = np.repeat(np.arange(len(n)), n)

    def starts(self) -> np.ndarray:
        """Words at which a window starts."""
        left = self.words.first[1:][self.doc] - np.arange(len(self.doc)) if len(self.doc) else np.zeros(0, np.int64)
        return np.flatnonzero(left >= self.span)

    def anchors(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Where windows start, where the anchor of each starts, and the fingerprints of the phrases from each word on."""
        start, phrases = self.starts(), grams(self.words.hash, self.phrase)
        best, at = phrases[start], start.copy()
        for k in range(1, self.span - self.phrase + 1):
            value = phrases[start + k]
            less = value < best
            best[less], at[less] = value[less], start[less] + k
        return start, at, phrases

    def line(self) -> tuple[bytes, np.ndarray]:
        """The words of all texts after one space each, a space and a line end after each text; and where each word starts."""
        w = self.words
        size = w.end - w.start
        before = np.cumsum(size) - size
        shift = np.arange(1, len(size) + 1) + 2 * self.doc
        texts = len(w.first) - 1
        ends = np.concatenate([[0], np.cumsum(size)])[w.first[1:]] + w.first[1:] + 2 * np.arange(texts) + 1
        out = np.full(int(size.sum()) + len(size) + 2 * texts, 32, np.uint8)
        inside = np.zeros(len(w.data) + 1, np.int8)
        inside[w.start] += 1
        np.add.at(inside, w.end, -1)
        out[np.arange(int(size.sum())) + np.repeat(shift, size)] = w.data[np.cumsum(inside)[:-1] > 0]
        out[ends] = 10
        return out.tobytes(), before + shift

    def phrase_texts(self, at: np.ndarray) -> list[bytes]:
        """The words of the phrases from some words on, joined by single spaces."""
        line, where = self.line()
        last = at + self.phrase - 1
        return [line[a:b] for a, b in zip(where[at].tolist(), (where[last] + self.words.end[last] - self.words.start[last]).tolist(), strict=True)]

    def located(self, phrases: list[bytes]) -> np.ndarray:
        """Words at which an occurrence of one of the phrases starts: all texts are streamed through the automaton of the phrases."""
        if not phrases:
            return np.zeros(0, np.int64)
        machine = ahocorasick.Automaton(ahocorasick.STORE_LENGTH)
        for p in phrases:
            machine.add_word(f" {p.decode('latin-1')} ")  # a byte a letter; spaces on either side keep to whole words
        machine.make_automaton()
        line, where = self.line()
        hits = np.fromiter((end - size for end, size in machine.iter(line.decode("latin-1"))), np.int64)  # the letter before the first space
        return np.searchsorted(where, hits + 2)

    def windows(self, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """96 bits of fingerprint of the windows from some words on, as 64 and 32."""
        a = grams(self.words.hash, self.span)[start]
        b = grams(mix(self.words.hash + np.uint64(0x5851F42D)), self.span)[start]
        return a, (b >> np.uint64(32)).astype(np.uint32)


def _parts_of(hashes: np.ndarray, parts: int):
    """(range, places) of sorted values, by fingerprint range."""
    part = (hashes % np.uint64(parts)).astype(np.int32)
    order = np.argsort(part, kind="stable")
    cut = np.concatenate([[0], np.flatnonzero(np.diff(part[order])) + 1, [len(part)]]) if len(part) else np.zeros(1, np.int64)
    for lo, hi in zip(cut[:-1], cut[1:], strict=True):
        yield int(part[order[lo]]), order[lo:hi]


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(_BLOCK)], schema=_BLOCK)


def _anchors_of(span: int, parts: int):
    """The words of a chunk's anchors, by fingerprint range; ``extra`` tells which occur at several places. A chunk read in two parts just gives two blocks."""

    def run(batches):
        for rows in _chunks(batches):
            chunk, number = Chunk(_column(rows, "text"), span), rows.column("chunk")[0].as_py()
            _, at, phrases = chunk.anchors()
            own = np.unique(at)
            hashes, first, count = np.unique(phrases[own], return_index=True, return_counts=True)
            texts = chunk.phrase_texts(own[first])
            yield _rows([(part, number, PHRASES, b"\n".join([texts[i] for i in places.tolist()]), (count[places] > 1).tobytes()) for part, places in _parts_of(hashes, parts)])

    return run


def _chunks(batches):
    """Whole chunks out of batches in which a chunk's rows are consecutive."""
    rest = None
    for batch in batches:
        if not batch.num_rows:
            continue
        whole = pa.Table.from_batches([batch] if rest is None else [*rest.to_batches(), batch]).combine_chunks()
        number = whole.column("chunk").to_numpy()
        cut = np.concatenate([[0], np.flatnonzero(np.diff(number)) + 1])
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            yield whole.slice(a, b - a)
        rest = whole.slice(cut[-1])
    if rest is not None:
        yield rest


def _column(rows: pa.Table, name: str) -> pa.Array:
    column = rows.column(name).combine_chunks()
    return column if isinstance(column, pa.Array) else pa.concat_arrays(column.chunks)


def _recurring(rows: pa.Table) -> pa.Table:
    """Of all blocks of a fingerprint range: each chunk's phrases that occur anywhere else or several times in it, compared word by word."""
    blocks = [x.split(b"\n") for x in rows.column("body").to_pylist()]
    several = [np.frombuffer(x, bool).tolist() for x in rows.column("extra").to_pylist()]
    seen = Counter()
    for texts in blocks:
        seen.update(texts)
    seen.update(t for texts, more in zip(blocks, several, strict=True) for t, x in zip(texts, more, strict=True) if x)
    kept = [b"\n".join([t for t in texts if seen[t] > 1]) for texts in blocks]
    return pa.table([rows.column("part"), rows.column("chunk"), rows.column("kind"), pa.array(kept, pa.binary()), pa.array([b""] * len(kept), pa.binary())], schema=_BLOCK)


_PRINT = np.dtype([("a", "<u8"), ("b", "<u4"), ("doc", "<i8")])


def _earlier(rows: pa.Table) -> pa.Table:
    """Of all blocks of a fingerprint range: each chunk's windows that a document with a smaller id holds in another chunk (of equal ids, one in an earlier chunk); places pass as they are."""
    kind, bodies = rows.column("kind").to_pylist(), rows.column("body").to_pylist()
    at = [i for i, k in enumerate(kind) if k == WINDOWS]
    sizes = np.array([len(bodies[i]) // _PRINT.itemsize for i in at], np.int64)
    prints = np.frombuffer(b"".join(bodies[i] for i in at), _PRINT)
    chunk = np.repeat(rows.column("chunk").to_numpy()[at], sizes)
    order = np.lexsort((chunk, prints["doc"], prints["b"], prints["a"]))
    own = prints[order]
    lead = np.ones(len(own), bool)
    lead[1:] = (own["a"][1:] != own["a"][:-1]) | (own["b"][1:] != own["b"][:-1])
    keep = np.zeros(len(own), bool)
    keep[order] = ~lead  # a chunk has one entry a window, so all but the first are later
    ends = np.cumsum(sizes)
    for i, e, n in zip(at, ends.tolist(), sizes.tolist(), strict=True):
        bodies[i] = prints["a"][e - n : e][keep[e - n : e]].tobytes()
    return pa.table([rows.column("part"), rows.column("chunk"), rows.column("kind"), pa.array(bodies, pa.binary()), rows.column("extra")], schema=_BLOCK)


def _gather(rows: pa.Table, kind: int) -> list[bytes]:
    return [x for x, k in zip(rows.column("body").to_pylist(), rows.column("kind").to_pylist(), strict=True) if k == kind and x]


def _ids(texts: pa.Table) -> np.ndarray:
    """Document ids for their order; rows without one come last."""
    return texts.column("doc_id").fill_null(np.iinfo(np.int64).max).to_numpy()


def _ordered(chunk: Chunk, start: np.ndarray, a: np.ndarray, b: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of windows by fingerprint, then document id, then place; and which are the first of theirs."""
    order = np.lexsort((start, ids[chunk.doc[start]], b, a))
    lead = np.ones(len(order), bool)
    lead[1:] = (a[order][1:] != a[order][:-1]) | (b[order][1:] != b[order][:-1])
    return order, lead


def _emit_windows(span: int, parts: int):
    def run(texts: pa.Table, found: pa.Table) -> pa.Table:
        phrases = [p for x in _gather(found, PHRASES) for p in x.split(b"\n")]
        if not texts.num_rows or not phrases:
            return _BLOCK.empty_table()
        chunk, ids, number = Chunk(_column(texts, "text"), span), _ids(texts), texts.column("chunk")[0].as_py()
        start, at, _ = chunk.anchors()
        mark = np.zeros(len(chunk.doc) + 1, bool)
        mark[chunk.located(phrases)] = True
        start = start[mark[at]]
        if not len(start):
            return _BLOCK.empty_table()
        a, b = chunk.windows(start)
        order, lead = _ordered(chunk, start, a, b, ids)
        first = order[lead]
        prints = np.empty(len(first), _PRINT)
        prints["a"], prints["b"], prints["doc"] = a[first], b[first], ids[chunk.doc[start[first]]]
        edge = np.concatenate([[0], np.flatnonzero(np.diff(start) != 1) + 1, [len(start)]])  # runs of places
        places = np.stack([start[edge[:-1]], np.diff(edge)]).astype(np.int64)
        rows = [(part, number, WINDOWS, prints[own].tobytes(), b"") for part, own in _parts_of(prints["a"], parts)]
        return pa.Table.from_batches([_rows([*rows, (number % parts, number, PLACES, places.tobytes(), b"")])])

    return run


def _joined(w: Words, keep: np.ndarray):
    """The kept words of each text, joined by one space."""
    texts = len(w.first) - 1
    doc = np.repeat(np.arange(texts), np.diff(w.first))[keep]
    start, end = w.start[keep], w.end[keep]
    last = np.ones(len(doc), bool)
    last[:-1] = doc[1:] != doc[:-1]
    data, edge = w.data.copy(), np.zeros(len(w.data) + 2, np.int8)
    stop = np.where(last, end, end + 1)  # what follows a word is white space unless the text ends
    data[end[~last]] = 32
    edge[start] += 1
    np.add.at(edge, stop, -1)
    taken = data[np.cumsum(edge)[: len(data)] > 0].tobytes()
    size = np.bincount(doc, weights=stop - start, minlength=texts).astype(np.int64)
    ends = np.cumsum(size)
    for a, b in zip((ends - size).tolist(), ends.tolist(), strict=True):
        yield taken[a:b]


def _finish(span: int):
    def run(texts: pa.Table, found: pa.Table) -> pa.Table:
        if not texts.num_rows:
            return _OUT.empty_table()
        chunk, ids = Chunk(_column(texts, "text"), span), _ids(texts)
        gone = np.zeros(len(chunk.doc) + 1, np.int64)
        for x in _gather(found, PLACES):
            first, n = np.frombuffer(x, np.int64).reshape(2, -1)
            start = np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum())
            a, b = chunk.windows(start)
            order, lead = _ordered(chunk, start, a, b, ids)
            later = np.isin(a, np.frombuffer(b"".join(_gather(found, WINDOWS)), np.uint64))
            later[order[~lead]] = True  # an earlier one is in this chunk
            np.add.at(gone, start[later], 1)
            np.add.at(gone, start[later] + span, -1)
        keep = np.cumsum(gone)[:-1] == 0
        first = chunk.words.first
        n = np.diff(first)
        left = np.bincount(chunk.doc[keep], minlength=len(n)).astype(np.int64)
        begins, ends = ~keep, ~keep
        begins[1:] &= keep[:-1] | (chunk.doc[1:] != chunk.doc[:-1])
        ends[:-1] &= keep[1:] | (chunk.doc[1:] != chunk.doc[:-1])
        lo, hi = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        base = first[chunk.doc[lo]]
        spans = pa.StructArray.from_arrays([pa.array((lo - base).astype(np.int64)), pa.array((hi - base).astype(np.int64))], ["first", "last"])
        removed = pa.ListArray.from_arrays(pa.array(np.searchsorted(chunk.doc[lo], np.arange(len(n) + 1)), pa.int32()), spans)
        kept = pa.array(list(_joined(chunk.words, keep)), pa.binary()).cast(pa.string())
        return pa.table([_column(texts, "doc_id"), pa.array(n.astype(np.int64)), pa.array((n - left).astype(np.int64)), kept, removed], schema=_OUT)

    return run


def drop_repeats(docs: DataFrame, span: int = 20, chunk: int = CHUNK) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``(doc_id, n_words, n_removed, kept, removed)`` for every row.

    Words are split at ASCII white space and kept as they are. A window is ``span`` consecutive words; a word goes when a
    window over it has a word sequence that also starts earlier (smaller doc_id, or earlier in the same document), judged
    on the input. ``kept`` holds the words that stay, joined by one space, ``removed`` the runs of words that go, by
    number, end exclusive. Anchors are compared word by word, windows across chunks by 96 bits of fingerprint. Null and
    empty texts have no words; texts shorter than a window lose none; an empty table gives no rows; rows without doc_id
    come last and, as rows of equal doc_id, in the order of storage; further columns are ignored.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    size = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    parts, buckets = max(12, size // RANGE), int(max(12, size // (4 * chunk)))
    name = f"chunks_{uuid.uuid4().hex}"
    docs.mapInArrow(_number(chunk), "chunk long, doc_id long, text string").write.bucketBy(buckets, "chunk").option("compression", "zstd").option("path", scratch_path(spark, "chunks")).saveAsTable(name)
    held = spark.table(name)
    anchors = held.mapInArrow(_anchors_of(span, parts), _BLOCK_DDL)
    phrases = materialise(anchors.groupBy("part").applyInArrow(_recurring, _BLOCK_DDL).where("octet_length(body) > 0"), "phrases")
    windows = held.groupBy("chunk").cogroup(phrases.groupBy("chunk")).applyInArrow(_emit_windows(span, parts), _BLOCK_DDL)
    found = materialise(windows.groupBy("part").applyInArrow(_earlier, _BLOCK_DDL).where("octet_length(body) > 0"), "earlier")
    return held.groupBy("chunk").cogroup(found.groupBy("chunk")).applyInArrow(_finish(span), _OUT_DDL)


def op9_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = drop_repeats(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
