"""Benchmark decontamination by latent semantic retrieval and checks for paraphrases.

Benchmark items are cut into passages of at most 64 words. Terms are the words of the benchmark; their
inverse document frequencies are counted over the passages of all documents. The TF-IDF matrix of the
passages is factored by a distributed randomised SVD: workers hold its rows and return their share of
A'(A X), the driver orthogonalises a matrix with as many rows as the benchmark has terms. Documents are
folded into that space window by window, in windows of the length class of the passages, four to a
window length. Windows whose cosine with a passage reaches ``cosine`` are candidates. A candidate is
decided on words: the longest common subsequence of passage and surroundings must hold ``verbatim``
of the passage, or ``paraphrase`` of it together with the answer: ``ANSWER`` of the words of the benchmark's
``answer`` column, or, where an item has none, words that carry ``WORTH`` of the passage's inverse document
frequencies, as what texts share by chance are words that all texts have.

The benchmark is read in groups of ``GROUP_ITEMS`` items, whose passages are cut into runs of at most
``RANK``, each with a space of its own: a space is as wide as its passages are many, so none of them is left
without a place in it, whatever its words. What is broadcast is bounded by ``SPACES_A_PASS`` spaces that go through
the documents at once; an item's passages may lie in several spaces, and its best verdict counts.

Words are lower-cased runs of letters and digits (all non-ASCII characters count as letters). Defined
results: null and empty texts match nothing, on either side; passages of fewer than ``SHORT`` words
must be found in full; repeated items or documents match on their own; extra columns are ignored or,
in ``without_contamination``, passed through.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.llm.storage import table, written
from path_by_example.llm.words import U, Words, in_chunks, words_of

RANK, OVERSAMPLE = 128, 16
PASSAGE, STEP, SHORT = 64, 32, 8
CLASSES = (8, 16, 32, 64)
COSINE, VERBATIM, PARAPHRASE, ANSWER, WORTH = 0.5, 0.8, 0.5, 0.75, 0.45
GROUP_ITEMS, SPACES_A_PASS = 1024, 32
_SUB = 1 << 11
#: Words around candidates that are looked at together.
_REGION_WORDS = 1 << 18
#: Blocks that are summed at once, and bytes of text.
_STRIP, CHUNK = 1 << 10, 1 << 22


def _words(texts: pa.Array) -> Words:
    return words_of(pc.utf8_lower(texts.cast(pa.large_string()).fill_null("")), alphanumeric=True)


@dataclass
class Passage:
    item: int
    words: list[int]
    answer: list[int] = field(default_factory=list)
    worth: dict[int, float] = field(default_factory=dict)


@dataclass
class Space:
    """A group's passages, its terms (sorted hashes) with their latent vectors, and passages by class."""

    passages: list[Passage]
    terms: np.ndarray
    idf: np.ndarray
    vectors: np.ndarray = field(default_factory=lambda: np.zeros((0, 0), np.float32))
    by_class: dict[int, tuple[np.ndarray, np.ndarray]] = field(default_factory=dict)


def passages_of(items: list[tuple[int, str | None, str | None]]) -> list[Passage]:
    """From (item_id, text, answer)."""
    words = _words(pa.array([t for _, t, _ in items], pa.string()))
    answers = _words(pa.array([a for _, _, a in items], pa.string()))
    out = []
    for k, (item, _, _) in enumerate(items):
        own = words.hash[words.first[k] : words.first[k + 1]].tolist()
        wanted = answers.hash[answers.first[k] : answers.first[k + 1]].tolist()
        for a in range(0, max(1, len(own) - PASSAGE + STEP), STEP):
            if part := own[a : a + PASSAGE]:
                out.append(Passage(item, part, wanted))
    return out


def _term_ids(terms: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """Places of words among the terms, -1 for others; many words are looked up by the leading bits of their hashes."""
    if len(hashes) < 1 << 14:
        at = np.minimum(np.searchsorted(terms, hashes), len(terms) - 1)
        return np.where(terms[at] == hashes, at, -1)
    starts = np.append(np.searchsorted(terms, np.arange(1 << 16, dtype=U) << U(48)), len(terms))
    lead = (hashes >> U(48)).astype(np.int64)
    at = starts[lead]
    out = np.where(terms[np.minimum(at, len(terms) - 1)] == hashes, at, -1)
    held = np.diff(starts)
    for k in range(1, held.max()):  # terms that share their leading bits
        more = np.flatnonzero((held > k)[lead])
        hit = more[terms[at[more] + k] == hashes[more]]
        out[hit] = at[hit] + k
    return out


def document_frequencies(docs: DataFrame, terms: list[np.ndarray]) -> tuple[list[np.ndarray], int]:
    """In how many 64-word passages of ``docs`` each group's terms are, and how many passages there are."""
    every = np.unique(np.concatenate(terms))

    def count(batches):
        total, found = 0, np.zeros(len(every), np.int64)
        for batch in in_chunks(batches, 0, CHUNK):
            words = _words(batch.column(0))
            n = np.diff(words.first)
            blocks = -(-n // PASSAGE)
            text = np.repeat(np.arange(len(n)), n)
            block = (np.cumsum(blocks) - blocks)[text] + (np.arange(len(text)) - words.first[:-1][text]) // PASSAGE
            total += int(blocks.sum())
            ids = _term_ids(every, words.hash)
            there = ids >= 0
            met = np.unique(block[there] * len(every) + ids[there])
            found += np.bincount(met % len(every), minlength=len(every))
        yield pa.RecordBatch.from_arrays([pa.array([total], pa.int64()), pa.array([found.tobytes()], pa.binary())], ["n", "c"])

    def added(frame: pa.Table) -> pa.Table:
        counts = sum(np.frombuffer(c, np.int64) for c in frame.column("c").to_pylist())
        return pa.table({"n": pa.array([pc.sum(frame.column("n")).as_py()]), "c": pa.array([counts.tobytes()], pa.binary())})

    kind = "n long, c binary"
    each = docs.select(F.col("text").cast("string")).mapInArrow(count, kind)
    salted = each.withColumn("s", F.pmod(F.spark_partition_id(), F.lit(64)))
    some = salted.groupBy("s").applyInArrow(lambda t: added(t.select(["n", "c"])), kind)
    rows = some.collect()  # 64 at most
    whole = sum((np.frombuffer(r.c, np.int64) for r in rows), np.zeros(len(every), np.int64))
    return [whole[np.searchsorted(every, t)] for t in terms], sum(r.n for r in rows)


def _weights(space: Space, passage: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct term places and TF-IDF weights, of unit length."""
    ids, n = np.unique(_term_ids(space.terms, np.array(passage, U)), return_counts=True)
    w = n * space.idf[ids]
    return ids, w / max(np.linalg.norm(w), 1e-12)


def randomised_svd(spark: SparkSession, rows: list[tuple[np.ndarray, np.ndarray]], n_columns: int, rank: int = RANK, seed: int = 7) -> np.ndarray:
    """The leading right singular vectors, as columns, of a sparse matrix given by rows (places, weights)."""
    width = min(n_columns, len(rows), rank + OVERSAMPLE)
    cells = spark.createDataFrame([(i.astype(np.int64).tobytes(), w.tobytes()) for i, w in rows], "i binary, w binary").repartition(min(16, max(1, len(rows) // 32)))

    def gram(x: np.ndarray) -> np.ndarray:
        """A'(A x), each worker summing over its rows; shares are added block of columns by block."""
        shared = spark.sparkContext.broadcast(x)

        def share(batches):
            total = np.zeros((n_columns, x.shape[1]))
            for batch in batches:
                for i, w in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    at, weight = np.frombuffer(i, np.int64), np.frombuffer(w)
                    total[at] += np.outer(weight, weight @ shared.value[at])
            for b in range(0, n_columns, 4096):
                yield pa.RecordBatch.from_arrays([pa.array([b]), pa.array([total[b : b + 4096].tobytes()], pa.binary())], ["b", "x"])

        def added(frame: pa.Table) -> pa.Table:
            return pa.table({"b": frame.column("b")[:1], "x": pa.array([sum(np.frombuffer(v) for v in frame.column("x").to_pylist()).tobytes()], pa.binary())})

        kind = "b long, x binary"
        parts = cells.mapInArrow(share, kind).groupBy("b").applyInArrow(added, kind).collect()
        shared.destroy()
        return np.concatenate([np.frombuffer(r.x) for r in sorted(parts)]).reshape(n_columns, x.shape[1])

    basis = np.linalg.qr(gram(np.random.default_rng(seed).standard_normal((n_columns, width))))[0]
    basis = np.linalg.qr(gram(basis))[0]
    values, turned = np.linalg.eigh(basis.T @ gram(basis))
    return basis @ turned[:, np.argsort(-values)[: min(rank, width)]]


def _unfinished(benchmark: DataFrame) -> Iterator[Space]:
    """The spaces of one group of items after the other; only the group at hand is held."""
    answer = F.col("answer").cast("string") if "answer" in benchmark.columns else F.lit(None).cast("string")
    items = benchmark.select(F.col("item_id").cast("long"), F.col("text").cast("string"), answer.alias("answer")).filter("text is not null")
    n_groups = -(-items.count() // GROUP_ITEMS)
    for g in range(n_groups):
        part = items if n_groups == 1 else items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n_groups)) == g)
        passages = passages_of([tuple(r) for r in part.collect()])
        for a in range(0, len(passages), RANK):
            some = passages[a : a + RANK]
            yield Space(some, np.unique(np.array([w for p in some for w in p.words], U)), np.zeros(0))


def passes(made: Iterable[Space]) -> Iterator[list[Space]]:
    """Runs of about ``SPACES_A_PASS`` spaces; an item whose passages lie in neighbouring spaces is not parted."""
    run: list[Space] = []
    for space in made:
        parted = run and run[-1].passages[-1].item == space.passages[0].item
        if len(run) >= SPACES_A_PASS and not parted:
            yield run
            run = []
        run.append(space)
    if run:
        yield run


def spaces(docs: DataFrame, benchmark: DataFrame) -> Iterator[list[Space]]:
    """The spaces of each pass over the documents; ``benchmark``: (item_id, text) and perhaps ``answer``."""
    for some in passes(_unfinished(benchmark)):
        counts, total = document_frequencies(docs, [s.terms for s in some])
        for space, df in zip(some, counts, strict=True):
            space.idf = np.log((1 + total + len(space.passages)) / (1 + df)) + 0.05
            _finish(docs.sparkSession, space)
        yield some


def _finish(spark: SparkSession, space: Space) -> None:
    rows = [_weights(space, p.words) for p in space.passages]
    right = randomised_svd(spark, rows, len(space.terms))
    space.vectors = (space.idf[:, None] * right).astype(np.float32)
    latent = np.stack([(w[:, None] * right[i]).sum(axis=0) for i, w in rows])
    latent /= np.maximum(np.linalg.norm(latent, axis=1, keepdims=True), 1e-12)
    for p in space.passages:
        if not p.answer:
            at = {h: float(space.idf[np.searchsorted(space.terms, U(h))]) for h in set(p.words)}
            total = sum(at.values())
            p.worth = {h: w / total for h, w in at.items()}
    longest = np.array([len(p.words) for p in space.passages])
    kind = np.array([next(c for c in CLASSES if n <= c) for n in longest])
    for c in CLASSES:
        at = np.flatnonzero(kind == c)
        if len(at):
            space.by_class[c] = (at, latent[at].T.astype(np.float32))


def common_subsequence(masks: dict[int, int], n: int, words: list[int]) -> int:
    """Length of the longest common subsequence, a bit for each of the n words that ``masks`` marks."""
    full = (1 << n) - 1
    row = full
    for w in words:
        m = masks.get(w)
        if m is not None:
            hit = row & m
            row = ((row + hit) | (row - hit)) & full
    return n - row.bit_count()


def _masks(words: list[int]) -> dict[int, int]:
    out: dict[int, int] = {}
    for k, w in enumerate(words):
        out[w] = out.get(w, 0) | 1 << k
    return out


def verdict(passage: Passage, masks: dict[int, int], region: list[int]) -> tuple[float, bool] | None:
    """(share of the passage found in order, answer found) where that is contamination."""
    n, there = len(passage.words), set(region)
    if passage.answer:
        answered = sum(w in there for w in passage.answer) >= ANSWER * len(passage.answer)
    else:
        answered = sum(x for w, x in passage.worth.items() if w in there) >= WORTH
    least = 1.0 if n < SHORT else PARAPHRASE if answered else VERBATIM
    if sum(m.bit_count() for w, m in masks.items() if w in there) < least * n:  # no subsequence can be as long
        return None
    share = common_subsequence(masks, n, region) / n
    if share < least:
        return None
    return share, answered


def _windows(space: Space, words: Words, ids: np.ndarray, cosine: float) -> Iterator[tuple[np.ndarray, np.ndarray, int, np.ndarray]]:
    """(texts, first words, window length, passages) of the candidates of a batch, a run of windows at a time.

    Blocks of the smallest unit are summed once and added up to the units of longer classes; a text's
    blocks start at its first word, and a window may run on into the next text, whose words count for nothing later.
    """
    n = np.diff(words.first)
    unit, reach = min(space.by_class) // 4, max(space.by_class)
    blocks = -(-n // unit)
    start = np.cumsum(blocks) - blocks
    total = int(blocks.sum())
    owner = np.repeat(np.arange(len(n)), blocks)
    first = words.first[:-1][owner] + (np.arange(total) - start[owner]) * unit
    limit = words.first[1:][owner]
    vectors = np.vstack([space.vectors, np.zeros((1, space.vectors.shape[1]), np.float32)])
    nowhere = len(space.vectors)
    ids = np.append(np.where(ids < 0, nowhere, ids), nowhere)
    part = np.empty((_STRIP, vectors.shape[1]), np.float32)
    for a in range(0, total, _SUB):
        b = min(total, a + _SUB)
        c = min(total, b + reach // unit)
        level = np.zeros((_SUB + 2 * reach // unit, vectors.shape[1]), np.float32)
        for x in range(a, c, _STRIP):  # rows that stay in the cache while they are summed
            y = min(c, x + _STRIP)
            into, more = level[x - a : y - a], part[: y - x]
            for j in range(unit):
                at = first[x:y] + j
                np.take(vectors, np.where(at < limit[x:y], ids[np.minimum(at, len(ids) - 1)], nowhere), axis=0, out=more if j else into, mode="clip")
                if j:
                    into += more
        size = unit
        while True:
            pair = level[:-1] + level[1:]
            if 4 * size in space.by_class:
                passages, latent = space.by_class[4 * size]
                upto = -(-(b - a) * unit // size)
                window = pair[:upto] + pair[2 : upto + 2]
                norm = np.sqrt(np.einsum("ij,ij->i", window, window))
                w, p = np.divmod(np.flatnonzero(window @ latent >= np.maximum(cosine * norm, 1e-6)[:, None]), len(passages))
                at = a + w * (size // unit)
                yield owner[at], first[at], 4 * size, passages[p]
            if 4 * size >= reach:
                break
            level = pair[0::2]
            size *= 2


def _worths(space: Space) -> np.ndarray:
    """What each term is worth to each passage; the last column is for all other words."""
    worth = np.zeros((len(space.passages), len(space.terms) + 1), np.float32)
    for p, passage in enumerate(space.passages):
        own = list(set(passage.words))
        worth[p, np.searchsorted(space.terms, np.array(own, U))] = [passage.worth.get(w, 1.0) for w in own]
    return worth


def _surrounded(worth: np.ndarray, least: np.ndarray, ids: np.ndarray, low: np.ndarray, high: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Which surroundings low .. high can hold their passage p: a subsequence of a share of it needs as many of its words there, and no fewer are worth enough."""
    width, others = int((high - low).max(initial=1)), worth.shape[1] - 1
    run = max(1, _REGION_WORDS // width)
    kept = [np.zeros(0, bool)]
    for a in range(0, len(p), run):
        place = low[a : a + run, None] + np.arange(width)
        terms = ids[np.minimum(place, len(ids) - 1)]
        terms[(place >= high[a : a + run, None]) | (terms < 0)] = others
        around = worth.ravel()[terms + p[a : a + run, None] * worth.shape[1]]
        n = np.count_nonzero(around, axis=1)
        enough, verbatim = least[:, p[a : a + run]]
        kept.append((n >= enough) & ((n >= verbatim) | (around.sum(axis=1) >= WORTH - 1e-4)))
    return np.flatnonzero(np.concatenate(kept))


def _runs(windows: Iterator[tuple[np.ndarray, np.ndarray, int, np.ndarray]]) -> Iterator[tuple[np.ndarray, np.ndarray, int, np.ndarray]]:
    """Candidates of one window length gathered to runs, so that few short ones are looked at together."""
    held: dict[int, list] = {}
    joined = lambda size: (*(np.concatenate(x) for x in zip(*held[size], strict=True)), size)
    for texts, at, size, p in windows:
        held.setdefault(size, []).append((texts, at, p))
        if sum(len(x) for x, _, _ in held[size]) >= _REGION_WORDS:
            texts, at, p, _ = joined(size)
            yield texts, at, size, p
            held[size] = []
    for size, some in held.items():
        if some:
            texts, at, p, _ = joined(size)
            yield texts, at, size, p


def matches(space: Space, words: Words, ids: np.ndarray, cosine: float = COSINE) -> dict[tuple[int, int], tuple[float, bool]]:
    """(text, item) of a batch that are contamination, with the best verdict; ``ids``: places of the words among the terms."""
    out: dict[tuple[int, int], tuple[float, bool]] = {}
    masks: dict[int, dict[int, int]] = {}
    worth = _worths(space)
    length = np.array([len(p.words) for p in space.passages])
    least = np.stack([PARAPHRASE * length, VERBATIM * length])
    done: set[tuple[int, int, int, int]] = set()
    for texts, at, size, places in _runs(_windows(space, words, ids, cosine)):
        low, high = np.maximum(words.first[texts], at - size // 2), np.minimum(words.first[texts + 1], at + size + size // 2)
        some = _surrounded(worth, least, ids, low, high, places)
        for k, a, b, p in zip(*(x[some].tolist() for x in (texts, low, high, places)), strict=True):
            passage = space.passages[p]
            if (k, p, a, b) in done or out.get((k, passage.item)) == (1.0, True):
                continue
            done.add((k, p, a, b))
            if p not in masks:
                masks[p] = _masks(passage.words)
            found = verdict(passage, masks[p], words.hash[a:b].tolist())
            if found and found > out.get((k, passage.item), (0.0, False)):
                out[k, passage.item] = found
    return out


def best_matches(some: list[Space], texts: pa.Array) -> dict[tuple[int, int], tuple[float, bool]]:
    """``matches`` over several spaces, one verdict for each text and item."""
    out: dict[tuple[int, int], tuple[float, bool]] = {}
    words = _words(texts)
    if not len(words.hash):
        return out
    every = np.unique(np.concatenate([space.terms for space in some]))
    ids = _term_ids(every, words.hash)
    for space in some:
        own = np.append(_term_ids(space.terms, every), -1)
        for at, found in matches(space, words, own[ids]).items():
            out[at] = max(out.get(at, found), found)
    return out


def contamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, item_id, found, answered, verbatim) of documents that hold a benchmark item."""
    spark = docs.sparkSession
    kind = "doc_id long, item_id long, found double, answered boolean, verbatim boolean"
    out = spark.createDataFrame([], kind)
    plain = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    for some in spaces(docs, benchmark):
        shared = spark.sparkContext.broadcast(some)

        def judge(batches, shared=shared):
            for batch in in_chunks(batches, 1, CHUNK):
                found = [(k, item, *v) for (k, item), v in best_matches(shared.value, batch.column(1)).items()]
                if found:
                    at, item, share, answered = (list(c) for c in zip(*found, strict=True))
                    yield pa.RecordBatch.from_arrays(
                        [batch.column(0).take(pa.array(at)), pa.array(item, pa.int64()), pa.array(share), pa.array(answered), pa.array([s >= VERBATIM for s in share])],
                        ["doc_id", "item_id", "found", "answered", "verbatim"],
                    )

        # written pass by pass, so that no more than one pass's spaces are held
        out = out.unionByName(written(plain.mapInArrow(judge, kind), "contaminated"))
        shared.destroy()
    return out


def without_contamination(docs: DataFrame, benchmark: DataFrame, text: str = "text") -> DataFrame:
    """The rows of ``docs`` that hold no benchmark item, with all columns; no row moves."""
    spark = docs.sparkSession
    at = docs.columns.index(text)
    out, before = docs, None
    for some in spaces(docs.select(F.col(text).alias("text")), benchmark):
        if before is not None:  # the pass before has been over the documents: its spaces can go
            out = written(out, "sifted")
            before.destroy()
        shared = spark.sparkContext.broadcast(some)

        def sift(batches, shared=shared):
            for batch in in_chunks(batches, at, CHUNK):
                keep = np.ones(batch.num_rows, bool)
                keep[[k for k, _ in best_matches(shared.value, batch.column(at))]] = False
                yield batch.filter(pa.array(keep))

        out, before = out.mapInArrow(sift, docs.schema), shared
    return out


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
