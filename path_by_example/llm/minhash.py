"""Near-duplicate groups by one-permutation hashing.

One hash of every shingle is cut into bins by its leading bits, and the least hash of each bin is the
signature; an empty bin copies a bin drawn by a hash of its own number and of the attempt (optimal
densification). Bands of the signature are bucket keys. Texts with equal shingle sets are one class
and only its smallest id goes on, so copies make no pairs. In every bucket all members are paired
with one of them, its centre: a star, as many candidate edges as members. Candidates that the sizes
of the sets and their parity bitmaps leave open are confirmed on full shingle sets.
Stars alone could miss a link between two members that are not both near the centre, so buckets that
still hold several components get more stars around other centres, and at last a round that is complete:
members outside the component of the first centre against all members of other components. Shingles that no other document of such buckets has bound what a set can
share: members that they rule out leave, and pairs that they, the sizes or the parity
bitmaps rule out are never made. A parity bitmap holds, for each of its bits, whether an odd number of
a set's shingles hash to it; two bitmaps differ in at most as many bits as the sets differ in shingles,
so that bound never loses a link. Links that share no bucket are missed with probability (1 - s**rows)**bands, below 1e-7 at the similarities used here.

Components are found by star contractions on tables; nothing is collected.

Defined results: null, empty and blank texts have an empty set, 0 shingles and no links; a text with
fewer words than a shingle is one shingle of all its words; rows that repeat a doc_id are one node
whose rows all come back; rows without a doc_id have no links, no component and are kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.llm.components import components
from path_by_example.llm.storage import released, table, written
from path_by_example.llm.words import U, in_chunks, mix, window_hashes, words_of

BANDS, ROWS = 32, 4
MORE_CENTRES = 3
PART_MEMBERS = 4096
CHUNK = 1 << 21
N_BINS = BANDS * ROWS
PARITY_WORDS = 16
_ATTEMPTS = 64


def shingle_sets(batch: pa.RecordBatch, text: int, size: int) -> list[np.ndarray]:
    """For every row the sorted distinct hashes of its shingles."""
    words = words_of(batch.column(text), lower=True)
    shingles = window_hashes(words.hash, size)
    sets = []
    for a, b in zip(words.first[:-1], words.first[1:], strict=True):
        if b - a >= size:
            sets.append(np.unique(shingles[a : b - size + 1]))
        else:
            sets.append(window_hashes(words.hash[a:b], int(b - a), 1) if b > a else np.zeros(0, U))
    return sets


def signatures(sets: list[np.ndarray], n_bins: int = N_BINS) -> np.ndarray:
    """One row of ``n_bins`` values a set, densified; rows of empty sets are zero."""
    sign, filled = np.zeros((len(sets), n_bins), U), np.zeros((len(sets), n_bins), bool)
    width = (1 << 64) // n_bins
    bounds = np.array([k * width for k in range(n_bins)], U)
    for k, values in enumerate(sets):
        if len(values):
            at = np.searchsorted(values, bounds)
            ends = np.append(at[1:], len(values))
            filled[k] = at < ends
            sign[k, filled[k]] = values[at[filled[k]]]
    lacking = filled.any(axis=1)
    bins = np.arange(n_bins, dtype=U)
    found, attempt = filled.copy(), 0
    while len(open_rows := np.flatnonzero(lacking & ~found.all(axis=1))):
        source = (mix(bins, 7000 + attempt) % U(n_bins)).astype(np.int64)
        if attempt >= _ATTEMPTS * n_bins:  # never met by chance: the next filled bin to the right
            source = (np.arange(n_bins) + attempt) % n_bins
        take = ~found[open_rows] & filled[open_rows][:, source]
        sign[open_rows] = np.where(take, sign[open_rows][:, source], sign[open_rows])
        found[open_rows] |= take
        attempt += 1
    return sign


def band_keys(sign: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    keys = np.zeros((len(sign), bands), U)
    cut = sign.reshape(len(sign), bands, rows)
    for r in range(rows):
        keys = mix(keys ^ cut[:, :, r], r)
    return mix(keys ^ np.arange(bands, dtype=U), 99)


def document_signatures(docs: DataFrame, size: int) -> DataFrame:
    """(doc_id, n, lo, hi, keys array<long>): size, 128-bit hash and bucket keys of every set."""

    def run(batches):
        for batch in in_chunks(batches, 1, CHUNK):
            sets = shingle_sets(batch, 1, size)
            sign = signatures(sets)
            n = np.array([len(s) for s in sets])
            sums = [np.array([mix(s, salt).sum(dtype=U) for s in sets], U).view(np.int64) for salt in (11, 12)]
            keys = band_keys(sign).view(np.int64).ravel()
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), *map(pa.array, sums), pa.ListArray.from_arrays(np.arange(0, len(keys) + 1, BANDS, dtype=np.int32), keys)],
                ["doc_id", "n", "lo", "hi", "keys"],
            )

    plain = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return plain.mapInArrow(run, "doc_id long, n long, lo long, hi long, keys array<long>")


def document_sets(docs: DataFrame, size: int) -> DataFrame:
    """(doc_id, s array<long>): full shingle sets."""

    def run(batches):
        for batch in in_chunks(batches, 1, CHUNK):
            sets = shingle_sets(batch, 1, size)
            ends = np.cumsum([0, *map(len, sets)])
            flat = np.concatenate([*sets, np.zeros(0, U)]).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat)], ["doc_id", "s"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, s array<long>")


def _may_link(a: str, b: str, percent: int) -> Column:
    """What sizes leave open."""
    low, high = F.least(f"{a}.n", f"{b}.n"), F.greatest(f"{a}.n", f"{b}.n")
    return low * 100 >= high * percent


def parity_bitmaps(sets: DataFrame) -> DataFrame:
    """(doc_id, n, w struct of longs): the size and the parity bitmap of every set."""
    fields = [f"w{k}" for k in range(PARITY_WORDS)]
    n_bits = 64 * PARITY_WORDS

    def run(batches):
        for batch in batches:
            s = batch.column(1)
            n = np.diff(s.offsets.to_numpy())
            at = np.repeat(np.arange(len(n)), n) * n_bits + (s.flatten().to_numpy(zero_copy_only=False).view(U) % U(n_bits)).astype(np.int64)
            odd = (np.bincount(at, minlength=len(n) * n_bits) & 1).astype(np.uint8).reshape(len(n), n_bits)
            words = np.packbits(odd, axis=1).view(np.int64)
            w = pa.StructArray.from_arrays([pa.array(np.ascontiguousarray(words[:, k])) for k in range(PARITY_WORDS)], fields)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), w], ["doc_id", "n", "w"])

    return sets.select("doc_id", "s").mapInArrow(run, f"doc_id long, n long, w struct<{', '.join(f'{f}: long' for f in fields)}>")


def _parity_allows(a: str, b: str, n: Column, percent: int) -> Column:
    """Whether bitmaps ``a`` and ``b`` of sets with ``n`` shingles together leave a link open; exact, never a guess."""
    differ = sum((F.bit_count(F.col(f"{a}.w{k}").bitwiseXOR(F.col(f"{b}.w{k}"))) for k in range(1, PARITY_WORDS)), F.bit_count(F.col(f"{a}.w0").bitwiseXOR(F.col(f"{b}.w0"))))
    return differ * (100 + percent) <= n * (100 - percent)


def parity_open(pairs: DataFrame, maps: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) whose bitmaps leave a link open."""
    left, right = (maps.select(F.col("doc_id").alias(c), F.col("n").alias(f"n_{c}"), F.col("w").alias(f"w_{c}")) for c in "uv")
    met = pairs.join(left.hint("merge"), "u").join(right.hint("merge"), "v")
    return met.filter(_parity_allows("w_u", "w_v", F.col("n_u") + F.col("n_v"), percent)).select("u", "v")


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) whose full sets have 100 * |intersection| >= percent * |union|."""
    left, right = (sets.select(F.col("doc_id").alias(c), F.col("s").alias(f"s_{c}")) for c in "uv")
    met = pairs.join(left.hint("merge"), "u").join(right.hint("merge"), "v").withColumn("i", F.size(F.array_intersect("s_u", "s_v")))
    return met.filter(F.col("i") * 100 >= (F.size("s_u") + F.size("s_v") - F.col("i")) * percent).select("u", "v")


def _edge(a: str, b: str) -> list[Column]:
    return [F.greatest(a, b).alias("u"), F.least(a, b).alias("v")]


def _common_shingles(sets: DataFrame, ids: DataFrame) -> DataFrame:
    """(doc_id, n, c, w): the size of each of these sets, how many of its shingles another of them has, and its parity bitmap."""
    some = sets.join(ids.hint("merge"), "doc_id", "left_semi")
    alone = some.select("doc_id", F.explode("s").alias("h")).groupBy("h").agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("k")).filter("k = 1")
    own = alone.groupBy("doc_id").agg(F.count(F.lit(1)).alias("u"))
    sized = parity_bitmaps(some).join(own, "doc_id", "left")
    return sized.select("doc_id", "n", (F.col("n") - F.coalesce("u", F.lit(0))).alias("c"), "w")


def _root_table(roots: DataFrame):
    return roots.select(F.col("u").alias("rep"), F.col("v").alias("root")), lambda c: F.coalesce(F.col("root"), F.col(c))


def _open_buckets(members: DataFrame, roots: DataFrame) -> DataFrame:
    """``members`` of the buckets that hold several components, with ``root``."""
    of, root_of = _root_table(roots)
    placed = members.drop("root").withColumn("rep", F.col("a.rep")).join(of.hint("merge"), "rep", "left").withColumn("root", root_of("rep")).drop("rep")
    several = placed.groupBy("key").agg(F.min("root").alias("p"), F.max("root").alias("q")).filter("p <> q").select("key")
    return placed.join(several.hint("merge"), "key", "left_semi")


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of every row; reads ``docs`` (doc_id, text) several times.

    Joins whose smaller side grows with the corpus are hinted to merge: the plan is the same at every size.
    Finished steps are let go between turns, or what they leave fills the driver's heap.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sign = written(document_signatures(docs, size), "signatures")
    nodes = sign.filter((F.col("n") > 0) & F.col("doc_id").isNotNull())
    one = F.struct(F.col("doc_id").alias("rep"), "n", "keys")
    reps = written(nodes.groupBy("lo", "hi", "n").agg(F.min(one).alias("m")).select("lo", "hi", "m.*"), "classes")
    classes = reps.select("lo", "hi", "n", "rep")

    rows = reps.select(F.explode("keys").alias("key"), "rep")
    shared = rows.groupBy("key").agg(F.count(F.lit(1)).alias("k")).filter("k > 1")
    live = written(rows.join(shared.hint("merge"), "key"), "buckets")
    # The member with most company in its buckets is the best centre: an original rather than one of its copies.
    company = live.groupBy("rep").agg(F.sum("k").alias("d"))
    member = F.struct("d", F.xxhash64("rep").alias("o"), "rep", "n")
    seen = reps.select("rep", "n").join(company.hint("merge"), "rep").select("rep", member.alias("a"))
    members = written(live.select("key", "rep").join(seen.hint("merge"), "rep").select("key", "a"), "members")
    centres = members.groupBy("key").agg(F.max("a").alias("b"))
    starred = written(members.join(centres.hint("merge"), "key"), "stars")
    star = starred.filter((F.col("a.rep") != F.col("b.rep")) & _may_link("a", "b", percent))
    edges = written(star.select(*_edge("a.rep", "b.rep")).distinct(), "edges")

    wanted = company.select(F.col("rep").alias("doc_id"))
    sets = written(document_sets(docs.join(wanted.hint("merge"), "doc_id", "left_semi"), size), "sets")
    repeated = nodes.groupBy("doc_id").agg(F.min("lo").alias("p"), F.max("lo").alias("q")).filter("p <> q").select("doc_id")
    same = nodes.join(repeated, "doc_id").join(classes, ["lo", "hi", "n"]).select(F.col("doc_id").alias("u"), F.col("rep").alias("v"))
    close = written(parity_open(edges, parity_bitmaps(sets), percent), "open")
    links = written(confirmed(close, sets, percent).unionByName(same), "confirmed")
    roots = components(links)
    released(spark)

    held = _open_buckets(members, roots)
    common = _common_shingles(sets, held.select(F.col("a.rep").alias("doc_id")).distinct())
    able = common.filter(F.col("c") * 100 >= F.col("n") * percent).select(F.col("doc_id").alias("rep"), "c", "w")
    held = held.withColumn("rep", F.col("a.rep")).join(able.hint("merge"), "rep").select("key", "a", "c", "w", "root")
    held, tested, grown = written(held, "open"), edges, False
    for turn in range(MORE_CENTRES + 1):
        if grown:  # else the same buckets are open as before
            held = written(_open_buckets(held, roots), "open")
        last = turn == MORE_CENTRES
        # a turn's centre is any member; the last turn meets the members outside the largest company's component with all others
        rank = F.struct(F.col("a.d"), F.col("a.o")) if last else F.struct(F.lit(0), F.xxhash64("key", "a.rep", F.lit(turn)))
        centre = held.groupBy("key").agg(F.max(F.struct(rank.alias("r"), "a", "c", "w", "root")).alias("b"))
        one = held.join(centre.hint("merge"), "key").filter(F.col("root") != F.col("b.root"))
        if last:
            # a bucket's members are dealt in parts, each of which meets all others of the bucket: no task holds a hot bucket's pairs
            sizes = held.groupBy("key").agg(F.ceil(F.count(F.lit(1)) / F.lit(PART_MEMBERS)).cast("int").alias("parts"))
            part = F.pmod(F.xxhash64("a.rep"), F.col("parts")).cast("int")
            all_of = held.join(sizes.hint("merge"), "key").select(F.col("key").alias("k2"), F.struct("a", "c", "w", "root").alias("b"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("p2"))
            one = one.select("key", "a", "c", "w", "root").join(sizes.hint("merge"), "key").withColumn("part", part)
            one = one.join(all_of, (F.col("key") == F.col("k2")) & (F.col("part") == F.col("p2")), "inner")
        inner = F.least("c", "b.c")
        enough = inner * 100 >= (F.col("a.n") + F.col("b.a.n") - inner) * percent
        near = _parity_allows("w", "b.w", F.col("a.n") + F.col("b.a.n"), percent)
        pairs = one.select("a", F.col("b.a").alias("e"), "c", "w", "b", "root").filter((F.col("root") != F.col("b.root")) & enough & _may_link("a", "e", percent) & near)
        more = written(pairs.select(*_edge("a.rep", "e.rep")).distinct().join(tested, ["u", "v"], "left_anti"), "edges")
        grown = False
        if not more.isEmpty():
            tested = tested.unionByName(more)
            found = written(confirmed(more, sets, percent), "confirmed")
            if grown := not found.isEmpty():
                roots = components(roots.unionByName(found))
        released(spark)

    of, root_of = _root_table(roots)
    smallest = classes.join(of, "rep", "left").select("lo", "hi", "n", root_of("rep").alias("found"))
    rows = sign.select("doc_id", "n", "lo", "hi").join(smallest, ["lo", "hi", "n"], "left")
    of_node = rows.groupBy("doc_id").agg(F.min(F.coalesce("found", "doc_id")).alias("component_id"))
    return (
        sign.select("doc_id", F.col("n").alias("n_shingles"))
        .join(of_node, "doc_id", "left")
        .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
    )


def op9_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of A-Z lower-cased, shingles of three, links at 85 per cent."""
    return near_duplicates(table(spark, sf_dir, "documents"), size=3, percent=85)


_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"

#: Sets that are equal stand for each other. Of two sets that link, the rarest shingles, as many as the
#: threshold lets one set lack and one more, share one: those make the pairs that full sets confirm.
SQL = {
    "op9_minhash": f"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_UPPER.lower()}'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
t AS (
  SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS i, len(w) AS n_words FROM d),
s AS (
  SELECT DISTINCT doc_id, array_to_string(list(word) OVER ahead, ' ') AS x, i, n_words
  FROM t WINDOW ahead AS (PARTITION BY doc_id ORDER BY i ROWS BETWEEN CURRENT ROW AND 2 FOLLOWING)),
u AS (
  SELECT DISTINCT doc_id, md5(x) AS x FROM s WHERE i <= greatest(1, n_words - 2)),
c AS (
  SELECT doc_id, count(*) AS n, md5(string_agg(x, '' ORDER BY x)) AS k FROM u GROUP BY doc_id),
r AS (
  SELECT k, n, min(doc_id) AS rep FROM c GROUP BY k, n),
v AS (
  SELECT rep, n, x, count(*) OVER (PARTITION BY x) AS held FROM r JOIN u ON rep = doc_id),
p AS (
  SELECT rep, n, x FROM v QUALIFY row_number() OVER (PARTITION BY rep ORDER BY held, x) <= n - (85 * n + 99) // 100 + 1),
q AS (
  SELECT DISTINCT a.rep AS a, b.rep AS b, a.n + b.n AS both_n FROM p a JOIN p b ON a.x = b.x AND a.rep < b.rep
  WHERE 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n)),
l AS (
  SELECT q.a, q.b FROM q JOIN v e ON e.rep = q.a JOIN v g ON g.rep = q.b AND g.x = e.x
  GROUP BY q.a, q.b, both_n HAVING 100 * count(*) >= 85 * (both_n - count(*))),
o AS (
  SELECT rep AS node, rep AS found FROM r
  UNION SELECT m.b, o.found FROM o JOIN (SELECT a, b FROM l UNION ALL SELECT b, a FROM l) m ON m.a = o.node),
g AS (
  SELECT node, min(found) AS component FROM o GROUP BY node)
SELECT d.doc_id, coalesce(c.n, 0) AS n_shingles, coalesce(component, d.doc_id) AS component_id, coalesce(component, d.doc_id) = d.doc_id AS kept
FROM d LEFT JOIN c ON d.doc_id = c.doc_id LEFT JOIN r ON c.k = r.k AND c.n = r.n LEFT JOIN g ON g.node = r.rep""",
}
