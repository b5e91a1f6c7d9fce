"""Packing of tokenized documents into sequences of bounded length by best-two-fit.

Documents are tokenized, ended with one end token and, where longer than a sequence, cut; only the
first piece may be shorter than a sequence. What can be packed with what depends on lengths alone,
so the packing is planned on the histogram of piece lengths, which has as many entries as a sequence
has tokens, however large the corpus: a bin is filled greedily with the longest pieces that fit, then
its smallest piece is exchanged for two unpacked pieces if together they fill the widened gap more
tightly, and the pattern is repeated as often as the histogram allows. Pieces of one length are
interchangeable; each gets a rank among them (counted per salted group and offset by the counts of
the groups before, so that a length that very many pieces share is never in one task) and takes the
place that the plan gives to that rank.

Ids are those that the ``tokenizers`` library gives for the byte-level BPE file, added tokens of the file
included where a text spells them. The same merges are run by a faster library with equal ids; runs without
a break, on which its time is quadratic, go to the ``tokenizers`` library itself.

Defined results: a null text is empty, so one end token; an empty frame has no pieces; rows that
repeat a doc_id are documents of their own; extra columns are ignored.
"""

from __future__ import annotations

import base64
import functools
import json
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from path_by_example.llm.storage import table, written
from path_by_example.llm.words import in_chunks

CAPACITY, END_ID = 1024, 2
_LONG_RUN = re.compile(r"\S{1500}|\s{1500}")


def _file(name: str) -> str:
    from path_by_example import _tokenizer_assets

    return _tokenizer_assets.path(name)


@functools.cache
def _fast(path: str, whole: str):
    from path_by_example import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    with open(whole, encoding="utf-8") as text:
        added = {t["content"]: t["id"] for t in json.load(text)["added_tokens"]}
    return tiktoken.Encoding("byte-bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added)


@functools.cache
def _slow(path: str):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def token_ids(text: str, vocabulary: tuple[str, str] | None = None) -> list[int]:
    """Ids of a whole text, without the end token. ``vocabulary``: its files as ranks and as a tokenizer."""
    ranks, whole = vocabulary or (_file("byte_bpe_50k.tiktoken"), _file("byte_bpe_50k.json"))
    if len(text) >= 1500 and _LONG_RUN.search(text):
        return _slow(whole).encode(text, add_special_tokens=False).ids
    return _fast(ranks, whole).encode(text, allowed_special="all")


def cut(n: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens."""
    first = n if n <= capacity else n - capacity * ((n - 1) // capacity)
    return [(0, first)] + [(s, capacity) for s in range(first, n, capacity)]


def token_pieces(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32) of every document."""

    def tokenize(batches):
        for batch in in_chunks(batches, 1):
            ids_of, rows = batch.column(0), []
            for k, text in enumerate(batch.column(1)):
                ids = np.array([*token_ids(text.as_py() or "", vocabulary), end_id], dtype="<u4")
                rows += [(k, p, s, n, zlib.crc32(ids[s : s + n].tobytes())) for p, (s, n) in enumerate(cut(len(ids), capacity))]
            at, piece, start, length, crc = (np.array(c) for c in zip(*rows, strict=True)) if rows else [np.zeros(0, int)] * 5
            yield pa.RecordBatch.from_arrays(
                [ids_of.take(pa.array(at)), *(pa.array(x.astype(t)) for x, t in ((piece, "i4"), (start, "i8"), (length, "i8"), (crc, "i8")))],
                ["doc_id", "piece", "start", "length", "ids_crc32"],
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(
        tokenize, "doc_id long, piece int, start long, length long, ids_crc32 long"
    )


def plan_bins(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[dict[int, int], int]]:
    """(pattern, times): a pattern says how many pieces of each length are in a bin."""
    left = np.zeros(capacity + 1, dtype=np.int64)
    for length, n in counts.items():
        left[length] = n
    plan = []
    while len(there := np.flatnonzero(left)):
        opening = int(there[-1])
        used = np.zeros(capacity + 1, dtype=np.int64)
        used[opening] = 1
        gap, smallest = capacity - opening, 0
        while gap:
            fits = np.flatnonzero((left - used)[: gap + 1] > 0)
            if not len(fits):
                break
            length = smallest = int(fits[-1])
            n = min(gap // length, int(left[length] - used[length]))
            used[length] += n
            gap -= n * length
        if gap and smallest and (pair := _tighter(left - used, gap + smallest, smallest)):
            used[smallest] -= 1
            for length in pair:
                used[length] += 1
        parts = np.flatnonzero(used)
        times = int((left[parts] // used[parts]).min())
        left -= times * used
        plan.append(({int(p): int(used[p]) for p in parts[::-1]}, times))
    return plan


def _tighter(free: np.ndarray, room: int, least: int) -> tuple[int, int] | None:
    """Two free lengths whose sum is the largest in (least, room]."""
    lengths = np.flatnonzero(free[: room + 1] > 0)
    best, pair = least, None
    low, high = 0, len(lengths) - 1
    while low <= high:
        total = int(lengths[low] + lengths[high])
        if total > room or (low == high and free[lengths[low]] < 2):
            high -= 1
            continue
        if total > best:
            best, pair = total, (int(lengths[low]), int(lengths[high]))
        low += 1
    return pair


def places(plan: list[tuple[dict[int, int], int]]) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, ranks, each, first bin, offset): rank r of a length goes to bin
    first bin + (r - first rank) // each, at offset + length * ((r - first rank) % each)."""
    taken: dict[int, int] = {}
    rows, first_bin = [], 0
    for pattern, times in plan:
        offset = 0
        for length, each in pattern.items():
            rank = taken.get(length, 0)
            rows.append((length, rank, times * each, each, first_bin, offset))
            taken[length] = rank + times * each
            offset += length * each
        first_bin += times
    return rows


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` (with ``length``, ``doc_id``, ``piece``) with ``sequence_id`` and ``offset``; read several times."""
    spark = pieces.sparkSession
    counts = {r.length: r.n for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    rows = places(plan_bins(counts, capacity))
    kinds = ("length", "first", "ranks", "each", "bin", "at")
    schema = T.StructType([T.StructField(f"_{k}", T.LongType()) for k in kinds])
    where = spark.createDataFrame(rows, schema)

    salts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = pieces.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)))
    groups = dealt.groupBy("length", "_salt").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    offsets = groups.select("length", "_salt", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    within = Window.partitionBy("length", "_salt").orderBy("doc_id", "piece", "ids_crc32")
    ranked = (
        dealt.withColumn("_r", F.row_number().over(within) - 1)
        .join(offsets, ["length", "_salt"])
        .withColumn("_r", F.col("_r") + F.col("_before"))
    )
    hit = (F.col("length") == F.col("_length")) & (F.col("_r") >= F.col("_first")) & (F.col("_r") < F.col("_first") + F.col("_ranks"))
    nth = F.col("_r") - F.col("_first")
    return ranked.join(F.broadcast(where), hit).select(
        *pieces.columns,
        (F.col("_bin") + (nth - nth % F.col("_each")) / F.col("_each")).cast("long").alias("sequence_id"),
        (F.col("_at") + F.col("length") * (nth % F.col("_each"))).cast("long").alias("offset"),
    )


def packed_documents(docs: DataFrame) -> DataFrame:
    return pack(written(token_pieces(docs), "pieces"))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed_documents(table(spark, sf_dir, "documents").select("doc_id", "text"))
