"""Document quality from a linear-chain conditional random field over lines.

Every line of a text gets one of two labels, bad (0) or good (1). A line's features are measured on
its bytes and words, and it also sees the features of the lines before and after it. Emission
weights, start weights and a 2 x 2 transition table are fitted by maximum likelihood on a bounded
sample of labelled documents, whose lines carry the label of their document, and on as many mixed ones:
a block of lines of a document of the other label is laid into each, so that the chain sees where good
lines end and bad ones begin. A document's score is the mean of its lines' forward-backward marginals for
good, weighted by line length; the passes run over all documents of a batch at once, step by step along
the lines.

Parameters: ``sample_docs`` labelled documents with the smallest key hash are used for fitting, whole;
everything else covers whole texts of all documents.

Defined results: a null or empty text is one empty line; without labelled rows the score is 0.5; null
labels are not used; a document labelled more than once counts once for each of its labels; rows that
repeat score alike; an input column named like the score is replaced by it, other columns pass through.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from path_by_example.llm.storage import table
from path_by_example.llm.words import in_chunks, words_of

SAMPLE_DOCS = 2500
RIDGE = 2.0
_KINDS = 7  # lower-case and other letters, upper case, digits, marks of sentences, shouts, white space, symbols
N_OWN = 13
N_FEATURES = 3 * N_OWN + 2
#: Bytes of text measured at once: a byte costs some 30 bytes, a short line 1,000.
CHUNK = 1 << 20


def _kind_table() -> np.ndarray:
    kind = np.full(256, 6, np.uint8)
    kind[[*range(97, 123), *range(128, 256)]] = 0
    kind[65:91] = 1
    kind[48:58] = 2
    kind[[ord(c) for c in ".,;:'\"()-"]] = 3
    kind[[ord(c) for c in "!?"]] = 4
    kind[[32, *range(9, 14)]] = 5
    return kind


_KIND = _kind_table()


@dataclass
class Lines:
    """Lines of a batch: text k has the lines first[k] to first[k + 1]; there is at least one each."""

    first: np.ndarray
    size: np.ndarray
    features: np.ndarray


def line_features(texts: pa.Array) -> Lines:
    words = words_of(texts)
    data = words.data
    lengths = pc.binary_length(texts.cast(pa.large_string()).fill_null("")).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(lengths)
    breaks = np.flatnonzero(data == 10)
    # a line runs from a text's start or a line break to the next break or the text's end
    start = np.concatenate([ends - lengths, breaks + 1])
    text = np.concatenate([np.arange(len(lengths)), np.searchsorted(ends, breaks, side="right")])
    order = np.lexsort((start, text))
    start, text = start[order], text[order]
    first = np.searchsorted(text, np.arange(len(lengths) + 1))
    stop = np.empty(len(start), np.int64)
    stop[:-1] = start[1:] - 1
    last = first[1:] - 1
    stop[last] = ends
    size = stop - start

    kind = _KIND[data]
    share = np.zeros((len(start), _KINDS))
    for k in range(_KINDS):
        sums = np.concatenate([[0], np.cumsum(kind == k, dtype=np.int64)])
        share[:, k] = sums[stop] - sums[start]
    a, b = np.searchsorted(words.start, start), np.searchsorted(words.start, stop)
    n_words = b - a
    same = np.zeros(len(words.hash) + 1, np.int64)
    if len(words.hash) > 1:
        same[2:] = np.cumsum(words.hash[1:] == words.hash[:-1])
    inner = np.where(n_words > 1, same[np.minimum(b, len(same) - 1)] - same[np.minimum(a + 1, len(same) - 1)], 0)
    held = np.maximum(size, 1)
    letters = share[:, 0] + share[:, 1]
    tail = data[np.maximum(np.minimum(stop, len(data)) - 1, 0)] if len(data) else np.zeros(len(start), np.uint8)
    own = np.stack(
        [
            np.log1p(n_words),
            np.log1p(size),
            share[:, 1] / np.maximum(letters, 1),
            share[:, 2] / held,
            share[:, 3] / held,
            share[:, 4] / held,
            share[:, 5] / held,
            share[:, 6] / held,
            share[:, 6] / np.maximum(n_words, 1),
            letters / np.maximum(n_words, 1) / 10,
            inner / np.maximum(n_words - 1, 1),
            ((tail == 46) & (size > 0)).astype(float),
            (size == 0).astype(float),
        ],
        axis=1,
    )
    return Lines(first, size, with_neighbours(own, first))


def with_neighbours(own: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The lines' own features, those of the lines before and after, and whether a line opens or closes its text."""
    last = first[1:] - 1
    before, after = np.zeros_like(own), np.zeros_like(own)
    before[1:], after[:-1] = own[:-1], own[1:]
    opens, closes = np.zeros(len(own)), np.zeros(len(own))
    opens[first[:-1]], closes[last] = 1, 1
    before[first[:-1]], after[last] = 0, 0
    return np.hstack([own, before, after, opens[:, None], closes[:, None]])


@dataclass
class LineModel:
    mean: np.ndarray
    scale: np.ndarray
    weight: np.ndarray
    bias: float
    start: float
    change: np.ndarray

    def margins(self, features: np.ndarray) -> np.ndarray:
        """Emission score of good less that of bad."""
        return ((features - self.mean) / self.scale) @ self.weight + self.bias


def _by_length(first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Texts from long to short, and how many have more than t lines, for each t."""
    n = np.diff(first)
    order = np.argsort(-n, kind="stable")
    return order, np.searchsorted(-n[order], -np.arange(n.max(initial=0)), side="left")


def _passes(margin: np.ndarray, first: np.ndarray, start: float, change: np.ndarray):
    """Marginals of good, logarithm of the partition sum and expected transitions, over all texts."""
    order, active = _by_length(first)
    head = first[:-1][order]
    step = np.exp(change - change.max())
    emit = np.stack([np.exp(np.minimum(-margin, 0)), np.exp(np.minimum(margin, 0))], 1)
    log_z = np.maximum(margin, 0).sum() + change.max() * (len(margin) - len(head))
    alpha, beta = np.empty_like(emit), np.ones_like(emit)
    for t, n in enumerate(active):
        at = head[:n] + t
        now = emit[at] * (np.array([1.0, np.exp(start)]) if t == 0 else alpha[at - 1] @ step)
        total = now.sum(axis=1, keepdims=True)
        log_z += np.log(total).sum()
        alpha[at] = now / total
    pairs = np.zeros((2, 2))
    for t in range(len(active) - 1, 0, -1):
        at = head[: active[t]] + t
        ahead = emit[at] * beta[at]
        back = ahead @ step.T
        joint = alpha[at - 1][:, :, None] * step[None] * ahead[:, None, :]
        pairs += (joint / joint.sum(axis=(1, 2), keepdims=True)).sum(axis=0)
        beta[at - 1] = back / back.sum(axis=1, keepdims=True)
    both = alpha * beta
    return both[:, 1] / both.sum(axis=1), log_z, pairs


def _minimized(f, x: np.ndarray, steps: int = 80, memory: int = 8) -> np.ndarray:
    """Limited-memory quasi-Newton descent with step halving; f gives value and gradient."""
    value, slope = f(x)
    past: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(steps):
        d, weights = slope.copy(), []
        for s, y in reversed(past):
            weights.append((s @ d) / (s @ y))
            d -= weights[-1] * y
        if past:
            s, y = past[-1]
            d *= (s @ y) / (y @ y)
        for (s, y), w in zip(past, reversed(weights), strict=True):
            d += (w - (y @ d) / (s @ y)) * s
        size = 1.0 if past else 1.0 / max(1.0, np.abs(slope).sum())
        while size > 1e-10:
            moved = x - size * d
            new_value, new_slope = f(moved)
            if new_value <= value - 1e-4 * size * (slope @ d):
                break
            size /= 2
        else:
            break
        s, y = moved - x, new_slope - slope
        if s @ y > 1e-12:
            past = [*past, (s, y)][-memory:]
        gain, x, value, slope = value - new_value, moved, new_value, new_slope
        if gain < 1e-7 * max(1.0, abs(value)):
            break
    return x


def mixed_documents(own: list[np.ndarray], labels: np.ndarray, block: int = 20, seed: int = 5) -> list[tuple[np.ndarray, np.ndarray]]:
    """(own features, line labels): into every text goes a block of at most ``block`` lines of a text of the other label."""
    rng = np.random.default_rng(seed)
    of = [np.flatnonzero(labels == k) for k in (0, 1)]
    made = []
    for k, lines in enumerate(own):
        others = of[1 - labels[k]]
        if not len(others):
            continue
        other = own[others[rng.integers(len(others))]]
        n = int(rng.integers(1, min(block, len(other)) + 1))
        a, at = int(rng.integers(len(other) - n + 1)), int(rng.integers(len(lines) + 1))
        y = np.full(len(lines) + n, labels[k])
        y[at : at + n] = 1 - labels[k]
        made.append((np.concatenate([lines[:at], other[a : a + n], lines[at:]]), y))
    return made


def fit(lines: Lines, y: np.ndarray) -> LineModel:
    """``y``: 0 or 1 for every line."""
    n = lines.features.shape[1]
    if not len(y):
        return LineModel(np.zeros(n), np.ones(n), np.zeros(n), 0.0, 0.0, np.zeros((2, 2)))
    mean, scale = lines.features.mean(axis=0), lines.features.std(axis=0)
    scale = np.where(scale > 1e-9, scale, 1.0)
    x = (lines.features - mean) / scale
    y = y.astype(float)
    opens = lines.first[:-1]
    follows = np.ones(len(y), bool)
    follows[opens] = False
    after = np.flatnonzero(follows)
    seen = np.zeros((2, 2))
    np.add.at(seen, (y[after - 1].astype(int), y[after].astype(int)), 1)
    n_docs = len(opens)

    def loss(p: np.ndarray):
        weight, bias, start, change = p[:n], p[n], p[n + 1], p[n + 2 :].reshape(2, 2)
        margin = x @ weight + bias
        good, log_z, pairs = _passes(margin, lines.first, start, change)
        score = (y * margin).sum() + start * y[opens].sum() + (seen * change).sum()
        gap = good - y
        slope = np.concatenate([x.T @ gap, [gap.sum(), gap[opens].sum()], (pairs - seen).ravel()])
        return (log_z - score + RIDGE / 2 * (p @ p)) / n_docs, (slope + RIDGE * p) / n_docs

    p = _minimized(loss, np.zeros(n + 6))
    return LineModel(mean, scale, p[:n], float(p[n]), float(p[n + 1]), p[n + 2 :].reshape(2, 2))


def is_held_out(key: str | Column) -> Column:
    """Rows that are never learned from: crc32 of the id as text leaves remainder 1 modulo 3."""
    text = (F.col(key) if isinstance(key, str) else key).cast("string").cast("binary")
    return F.coalesce(F.crc32(text) % 3 == 1, F.lit(False))


def fit_from(docs: DataFrame, labels: DataFrame, label: str = "quality", sample_docs: int = SAMPLE_DOCS) -> LineModel:
    """Learn from the labelled documents that are not held out."""
    usable = labels.filter(~is_held_out("doc_id") & F.col("doc_id").isNotNull() & F.col(label).isin(0, 1))
    drawn = usable.select("doc_id", F.col(label).cast("int").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id", "y").limit(sample_docs)
    chosen = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(drawn), "doc_id")

    def measure(batches):
        for batch in in_chunks(batches, 1, CHUNK):
            lines = line_features(batch.column(1))
            own = lines.features[:, :N_OWN].astype(np.float32)
            cut = [own[a:b].tobytes() for a, b in zip(lines.first[:-1], lines.first[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(cut, pa.binary())], ["y", "f"])

    rows = chosen.select("y", "text").mapInArrow(measure, "y int, f binary").collect()
    rows.sort(key=lambda r: (bytes(r.f), r.y))
    own = [np.frombuffer(r.f, np.float32).reshape(-1, N_OWN).astype(float) for r in rows]
    labelled = np.array([r.y for r in rows], int)
    parts = [(x, np.full(len(x), k)) for x, k in zip(own, labelled, strict=True)] + mixed_documents(own, labelled)
    first = np.cumsum([0, *(len(x) for x, _ in parts)])
    whole = np.concatenate([*(x for x, _ in parts), np.zeros((0, N_OWN))])
    y = np.concatenate([*(k for _, k in parts), np.zeros(0, int)])
    features = with_neighbours(whole, first) if len(whole) else np.zeros((0, N_FEATURES))
    return fit(Lines(first, np.zeros(len(whole)), features), y)


def document_scores(lines: Lines, model: LineModel) -> tuple[np.ndarray, np.ndarray]:
    """Marginals of good by line, and their length-weighted mean by text."""
    good, _, _ = _passes(model.margins(lines.features), lines.first, model.start, model.change)
    weight = lines.size + 1.0
    at = lines.first[:-1]
    if not len(at):
        return good, np.zeros(0)
    return good, np.clip(np.add.reduceat(good * weight, at) / np.add.reduceat(weight, at), 0, 1)


def with_scores(batches: Iterator[pa.RecordBatch], at: int, model: LineModel, score: str) -> Iterator[pa.RecordBatch]:
    """The batches, in runs of ``CHUNK`` bytes, with the scores of column ``at`` as one more column."""
    for batch in in_chunks(batches, at, CHUNK):
        _, scores = document_scores(line_features(batch.column(at)), model)
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores)], [*batch.schema.names, score])


def with_quality(docs: DataFrame, model: LineModel, text: str = "text", score: str = "score") -> DataFrame:
    """``docs`` with its score as one more column; no row moves."""
    kept = docs.drop(score)
    at = kept.columns.index(text)
    schema = T.StructType([*kept.schema.fields, T.StructField(score, T.DoubleType())])
    return kept.mapInArrow(lambda batches: with_scores(batches, at, model, score), schema)


def line_labels(docs: DataFrame, model: LineModel) -> DataFrame:
    """(doc_id, line, p_good, good) of every line, numbered from 0."""

    def run(batches):
        for batch in in_chunks(batches, 1, CHUNK):
            lines = line_features(batch.column(1))
            good, _ = document_scores(lines, model)
            text = np.repeat(np.arange(batch.num_rows), np.diff(lines.first))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pa.array(text)), pa.array(np.arange(len(good)) - lines.first[:-1][text]), pa.array(good), pa.array(good >= 0.5)],
                ["doc_id", "line", "p_good", "good"],
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, line long, p_good double, good boolean")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_from(docs, table(spark, sf_dir, "labels"))
    scored = with_quality(docs, model)
    return scored.select("doc_id", is_held_out("doc_id").alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
