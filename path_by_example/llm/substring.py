"""Removal of passages that repeat an earlier document, by fixed-block anchors.

Every document is cut into consecutive blocks of 25 words. Whatever 50-word window two documents
share, it holds a whole block of either one, so the hashes of the blocks are an index complete for
such windows, with one entry for 25 words. All 25-word windows of all documents probe it; a probe that
meets a block, with a second document there, is an anchor. Anchors are then extended: the 50-word
windows that hold an anchor are confirmed by 128-bit hashes, the smallest document of every such
window is found, and runs of confirmed windows are the maximal repeats.

Probes travel packed: a batch of documents sends each bucket of hashes one row with the residual
hashes, positions and documents of its probes. Inside a batch a hash is sent once; that two documents
of the batch share it is sent as a flag and known to the batch already, so a passage that very many
documents share costs a bucket one entry a batch. A bucket's size is fixed (``BUCKET_WORDS``) and the
number of buckets follows the words of the corpus, so the residual hash stays as selective as it is.
False meetings only open windows that the 128-bit confirmation rejects.

Defined results: words are runs of bytes other than space and \\t \\n \\v \\f \\r, unchanged; a null
or blank text has none; the windows of rows without a doc_id are neither sources nor removed; rows
that repeat a doc_id and its text are one document for the comparison and come back row by row (a
doc_id must not stand for different texts: they would share their marked positions).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.llm.storage import released, table, written
from path_by_example.llm.words import U, Words, in_chunks, packed, window_hashes, words_of

WINDOW = 50
BLOCK = WINDOW // 2
BUCKET_WORDS, LEAST_BUCKETS = 4_000_000, 24
CHUNK = 1 << 22


def _locate(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Text number and position in it of every word."""
    text = np.repeat(np.arange(len(words.first) - 1), np.diff(words.first))
    return text, np.arange(len(words.hash)) - words.first[:-1][text]


def _starts(words: Words, text: np.ndarray, position: np.ndarray, n: int) -> np.ndarray:
    """Words from which n words follow in the same text."""
    return np.flatnonzero(position + n <= np.diff(words.first)[text])


def _runs(docs: np.ndarray, positions: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """Positions grouped by document; both sorted by it."""
    cuts = np.flatnonzero(np.diff(docs)) + 1
    for d, p in zip(docs[np.concatenate([[0], cuts])] if len(docs) else [], np.split(positions, cuts), strict=False):
        yield int(d), p


def _intervals(positions: np.ndarray, reach: int) -> np.ndarray:
    """Disjoint intervals [a, b) covering [p, p + reach) for sorted positions, flat."""
    if not len(positions):
        return np.zeros(0, np.uint32)
    cut = np.flatnonzero(positions[1:] > positions[:-1] + reach)
    return np.stack([positions[np.append(0, cut + 1)], positions[np.append(cut, len(positions) - 1)] + reach], 1).astype(np.uint32).ravel()


_MESSAGE = "bucket int, docs binary, counts binary, pos binary, hash binary, flags binary, doc_id long, spans binary"


def _rows(**columns: list) -> pa.RecordBatch:
    kinds = {"bucket": pa.int32(), "doc_id": pa.int64()}
    names = ("bucket", "docs", "counts", "pos", "hash", "flags", "doc_id", "spans")
    n = len(next(iter(columns.values())))
    return pa.RecordBatch.from_arrays([pa.array(columns.get(c, [None] * n), kinds.get(c, pa.binary())) for c in names], names)


def _send(bucket, doc, pos, value, flag) -> pa.RecordBatch | None:
    """One packed row a bucket; arrays are sorted by bucket, document and position here."""
    if not len(bucket):
        return None
    order = np.lexsort((pos, doc, bucket))
    bucket, doc, pos, value, flag = (x[order] for x in (bucket, doc, pos, value, flag))
    cuts = np.flatnonzero(np.diff(bucket)) + 1
    out: dict[str, list] = {c: [] for c in ("bucket", "docs", "counts", "pos", "hash", "flags")}
    for a, b in zip(np.append(0, cuts), np.append(cuts, len(bucket)), strict=True):
        ends = np.append(np.flatnonzero(np.diff(doc[a:b])) + 1, b - a)
        counts = np.diff(ends, prepend=0)
        ids = doc[a:b][ends - 1]
        out["bucket"].append(int(bucket[a]))
        out["docs"].append(np.diff(ids, prepend=0).astype(np.int64).tobytes())
        out["counts"].append(counts.astype(np.uint32).tobytes())
        out["pos"].append(pos[a:b].astype(np.uint32 if pos[a:b].max() > 65535 else np.uint16).tobytes())
        out["hash"].append(value[a:b].tobytes())
        out["flags"].append(flag[a:b].tobytes())
    return _rows(**out)


def _received(row: dict, value: np.dtype) -> tuple[np.ndarray, ...]:
    doc = np.repeat(np.cumsum(np.frombuffer(row["docs"], np.int64)), np.frombuffer(row["counts"], np.uint32))
    pos = np.frombuffer(row["pos"], np.uint16 if len(row["pos"]) == 2 * len(doc) else np.uint32)
    return doc, pos, np.frombuffer(row["hash"], value), np.frombuffer(row["flags"], np.uint8)


def _groups(sorted_values: np.ndarray) -> np.ndarray:
    """The number of each element's run of equal values."""
    return np.concatenate([[0], np.cumsum(sorted_values[1:] != sorted_values[:-1])]) if len(sorted_values) else np.zeros(0, int)


def _shared(group: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For every group its smallest and largest document."""
    first = np.flatnonzero(np.diff(group, prepend=-1))
    return np.minimum.reduceat(doc, first), np.maximum.reduceat(doc, first)


def _spans(doc: np.ndarray, pos: np.ndarray, n_buckets: int = 1) -> pa.RecordBatch | None:
    """Single positions as spans by document; those that a batch finds itself are spread over the buckets."""
    if not len(doc):
        return None
    doc, pos = doc.astype(np.int64), pos.astype(np.int64)
    order = np.lexsort((pos, doc))
    ids, spans = [], []
    for d, p in _runs(doc[order], pos[order]):
        ids.append(d)
        spans.append(_intervals(p, 1).tobytes())
    return _rows(doc_id=ids, spans=spans, bucket=[d % n_buckets for d in ids])


def probes(docs: DataFrame, n_buckets: int) -> DataFrame:
    """Packed rows of 25-word windows for the buckets, and anchor spans that batches found by themselves."""

    def run(batches):
        for batch in in_chunks(batches, 1, CHUNK):
            words = words_of(batch.column(1))
            if not len(words.hash):
                continue
            text, position = _locate(words)
            at = _starts(words, text, position, BLOCK)
            value = window_hashes(words.hash, BLOCK)[at]
            doc, pos = batch.column(0).to_numpy()[text[at]], position[at]
            order = np.lexsort((pos, doc, value))
            value, doc, pos = value[order], doc[order], pos[order]
            group = _groups(value)
            if not len(group):
                continue
            low, high = _shared(group, doc)
            several = (low < high)[group]
            local = _spans(doc[several], pos[several], n_buckets)
            if local is not None:
                yield local
            first = np.flatnonzero(np.diff(group, prepend=-1))
            is_block = np.maximum.reduceat((pos % BLOCK == 0).astype(np.uint8), first)
            one_doc = ~several
            send = np.sort(np.concatenate([first[several[first]], np.flatnonzero(one_doc)]))
            flag = is_block[group[send]] | several[send].astype(np.uint8) << 1
            bucket = (value[send] % U(n_buckets)).astype(np.int64)
            rest = (value[send] >> U(32)).astype(np.uint32)
            sent = _send(bucket, doc[send], pos[send], rest, flag)
            if sent is not None:
                yield sent

    return docs.mapInArrow(run, _MESSAGE)


def _parts(frame: pa.Table, value: type) -> tuple[pa.Table, list[np.ndarray]]:
    """A bucket's rows: ready spans, and the arrays of all its messages."""
    ready = frame.filter(pc.is_valid(frame.column("spans"))).select(["doc_id", "spans"])
    sent = frame.filter(pc.is_valid(frame.column("docs"))).select(["docs", "counts", "pos", "hash", "flags"])
    parts = [_received(r, np.dtype(value)) for b in sent.to_batches() for r in b.to_pylist()]
    return ready, [np.concatenate(x) for x in zip(*parts, strict=True)] if parts else []


def _answer(ready: pa.Table, doc: np.ndarray, pos: np.ndarray) -> pa.Table:
    made = _spans(doc, pos)
    return ready if made is None else pa.concat_tables([ready, pa.Table.from_batches([made]).select(["doc_id", "spans"]).cast(ready.schema)])


def _meet(frame: pa.Table) -> pa.Table:
    """A bucket: the probes that meet a block and another document, as spans of anchors a document."""
    ready, parts = _parts(frame, np.uint32)
    if not parts:
        return ready
    doc, pos, value, flags = parts
    order = np.argsort(value, kind="stable")
    group = _groups(value[order])
    low, high = _shared(group, doc[order])
    flag = np.bitwise_or.reduceat(flags[order], np.flatnonzero(np.diff(group, prepend=-1)))
    hit = ((low < high) | (flag > 1)) & (flag % 2 > 0)
    found = order[hit[group]]
    return _answer(ready, doc[found], pos[found])


def _marks(spans: list[bytes], n: int) -> np.ndarray:
    """How many spans cover each of n positions, as booleans."""
    edge = np.zeros(n + 1, np.int32)
    for raw in spans:
        pairs = np.frombuffer(raw, np.uint32).reshape(-1, 2)
        np.add.at(edge, np.minimum(pairs[:, 0], n), 1)
        np.add.at(edge, np.minimum(pairs[:, 1], n), -1)
    return np.cumsum(edge[:n]) > 0


def _joined(docs: DataFrame, spans: DataFrame, how: str) -> DataFrame:
    each = spans.groupBy("doc_id").agg(F.collect_list("spans").alias("spans"))
    return docs.join(each.hint("merge"), "doc_id", how).select("doc_id", "text", "spans")


def extensions(anchored: DataFrame, n_buckets: int) -> DataFrame:
    """Packed rows of the 50-word windows that hold an anchor, and windows a batch confirmed by itself."""

    def run(batches):
        for batch in in_chunks(batches, 1, CHUNK):
            words = words_of(batch.column(1))
            text, position = _locate(words)
            wanted = np.zeros(len(words.hash), bool)
            for k, spans in enumerate(batch.column(2).to_pylist()):
                a, b = words.first[k], words.first[k + 1]
                hits = _marks(spans, int(b - a))
                sums = np.concatenate([[0], np.cumsum(hits), np.full(WINDOW, hits.sum())])
                wanted[a:b] = sums[WINDOW - BLOCK + 1 : WINDOW - BLOCK + 1 + b - a] > sums[: b - a]
            at = _starts(words, text, position, WINDOW)
            at = at[wanted[at]]
            if not len(at):
                continue
            values = [window_hashes(words.hash, WINDOW, salt)[at] for salt in (0, 1)]
            doc, pos = batch.column(0).to_numpy()[text[at]], position[at]
            order = np.lexsort((pos, doc, values[1], values[0]))
            v0, v1, doc, pos = (x[order] for x in (*values, doc, pos))
            group = np.concatenate([[0], np.cumsum((v0[1:] != v0[:-1]) | (v1[1:] != v1[:-1]))])
            low, _ = _shared(group, doc)
            later = doc > low[group]
            local = _spans(doc[later], pos[later], n_buckets)
            if local is not None:
                yield local
            keep = np.flatnonzero(~later)
            pair = np.stack([v0[keep], v1[keep]], 1)
            sent = _send((v0[keep] % U(n_buckets)).astype(np.int64), doc[keep], pos[keep], pair, np.zeros(len(keep), np.uint8))
            if sent is not None:
                yield sent

    return anchored.mapInArrow(run, _MESSAGE)


def _confirm(frame: pa.Table) -> pa.Table:
    """A bucket: windows whose words also start in a smaller document, as spans a document."""
    ready, parts = _parts(frame, np.uint64)
    if not parts:
        return ready
    doc, pos, value = parts[0], parts[1], parts[2].reshape(-1, 2)
    order = np.lexsort((value[:, 1], value[:, 0]))
    v = value[order]
    group = np.concatenate([[0], np.cumsum((v[1:] != v[:-1]).any(axis=1))])
    low, _ = _shared(group, doc[order])
    later = order[doc[order] > low[group]]
    return _answer(ready, doc[later], pos[later])


def repeated_spans(docs: DataFrame) -> DataFrame:
    """(doc_id, spans): positions of windows that also start in a smaller document, as packed intervals."""
    n_words = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_buckets = max(LEAST_BUCKETS, int(n_words / 5 / BUCKET_WORDS) + 1)
    known = docs.filter(F.col("doc_id").isNotNull())
    kind = "doc_id long, spans binary"
    anchors = written(probes(known, n_buckets).groupBy("bucket").applyInArrow(_meet, kind), "anchors")
    released(docs.sparkSession)
    opened = extensions(_joined(known, anchors, "inner"), n_buckets)
    return opened.groupBy("bucket").applyInArrow(_confirm, kind)


def _covered(hashes: np.ndarray, marked: np.ndarray) -> np.ndarray:
    """Words that a confirmed window covers; a marked window stands for all of its text with the same words."""
    n = len(hashes)
    if n < WINDOW or not marked.any():
        return np.zeros(n, bool)
    a, b = (window_hashes(hashes, WINDOW, salt) for salt in (0, 1))
    starts = marked[: len(a)].copy()
    same = np.isin(a, a[starts]) & np.isin(b, b[starts])
    edge = np.zeros(n + 1, np.int32)
    edge[: len(a)][same] += 1
    edge[WINDOW : WINDOW + len(a)][same] -= 1
    return np.cumsum(edge[:n]) > 0


def remove_repeats(docs: DataFrame) -> DataFrame:
    """(doc_id, n_words, n_removed, kept): the words of every text that no repeat covers, joined by one space."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    spans = written(repeated_spans(docs), "repeats")
    released(docs.sparkSession)

    def run(batches):
        for batch in in_chunks(batches, 1, CHUNK):
            words = words_of(batch.column(1))
            total, removed, kept = [], [], []
            for k, raw in enumerate(batch.column(2).to_pylist()):
                a, b = int(words.first[k]), int(words.first[k + 1])
                gone = _covered(words.hash[a:b], _marks(raw, b - a)) if raw else np.zeros(b - a, bool)
                stay = np.flatnonzero(~gone) + a
                total.append(b - a)
                removed.append(int(gone.sum()))
                kept.append(_joined_words(words, stay))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "n_words", "n_removed", "kept"])

    return _joined(docs, spans, "left").mapInArrow(run, "doc_id long, n_words long, n_removed long, kept string")


def _joined_words(words: Words, stay: np.ndarray) -> str:
    """Words of one text with single spaces: bytes of the words and one byte after each, copied at once."""
    if not len(stay):
        return ""
    start, size = words.start[stay], words.end[stay] - words.start[stay] + 1
    at = np.cumsum(size)
    source = np.repeat(start - (at - size), size) + np.arange(at[-1])
    out = words.data[np.minimum(source, len(words.data) - 1)]
    out[at - 1] = 32
    return out[:-1].tobytes().decode()


def op6_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = remove_repeats(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


#: Words a row each; a window is its words joined by spaces, which no word holds.
SQL = {
    "op6_substring": f"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
t AS (
  SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS i FROM d),
s AS (
  SELECT doc_id, i, word, count(*) OVER ahead AS n, md5(array_to_string(list(word) OVER ahead, ' ')) AS h
  FROM t WINDOW ahead AS (PARTITION BY doc_id ORDER BY i ROWS BETWEEN CURRENT ROW AND {WINDOW - 1} FOLLOWING)),
f AS (
  SELECT h, min(doc_id) AS origin FROM s WHERE n = {WINDOW} GROUP BY h),
m AS (
  SELECT s.doc_id, i, word, coalesce(n = {WINDOW} AND origin < s.doc_id, false) AS repeats FROM s LEFT JOIN f ON s.h = f.h),
c AS (
  SELECT doc_id, i, word, bool_or(repeats) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {WINDOW - 1} PRECEDING AND CURRENT ROW) AS gone FROM m),
k AS (
  SELECT doc_id, count(*) AS n_words, count(*) FILTER (WHERE gone) AS n_removed, string_agg(word, ' ' ORDER BY i) FILTER (WHERE NOT gone) AS kept FROM c GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN k ON d.doc_id = k.doc_id""",
}
