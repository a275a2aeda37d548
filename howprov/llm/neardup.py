"""MinHash near-duplicates: one-permutation hashing with optimal densification, banded buckets, star-shaped candidate edges.

A document's set holds the distinct k-word shingles of its whole text (A-Z lower-cased; with fewer words the whole sequence is
one). Shingles are hashed to 64 bits once and ranges of hash values are the bins, so that one sort gives all minima; an empty bin
borrows from the first occupied bin in a fixed random order of its own. Documents with equal sets fall together first; their
representatives meet in band buckets. Each bucket proposes star edges from a hub, the member that shares most buckets, to the
others; pairs whose 2048-bit sketches are far apart are left out (a pair at the threshold is with a probability of 3e-7; ``slack=None`` leaves none out), the rest is confirmed on the full sets. While members of
a bucket still are in different components, other members become its hubs, so that no pair of a bucket goes unlinked for want
of a shared hub, yet a group of n near copies that one hub links costs about n edges for each band.

Null and empty texts have no set and link with nothing. Rows that share a doc_id are one document with the links of all of them; rows without doc_id
take no part, have no component and are kept. Two sets over the threshold meet with a probability of at least
1 - (1 - t^rows)^bands: 1 - 7e-6 at t = 0.8 and 1 - 3e-8 at 0.85.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, discard, table, temporary, worker_cache
from .components import components

BANDS, ROWS = 30, 5
#: So many distinct words are hashed from memory in a worker; the table is emptied beyond.
CACHED = 100_000
#: A bucket's first rounds have one hub each, from its middle; the next has HUBS, each later one four times as many.
CENTRAL_ROUNDS, HUBS = 3, 16
#: Pairs whose sketches differ in more bits than those of a pair at the threshold do, plus so many standard deviations, aren't confirmed; None confirms every candidate.
SKETCH_BITS, SKETCH_SLACK = 2048, 5.0
#: So many products are made at a time for a sketch; so many hubs of a bucket meet so many of its members at a time, give or take a few.
SKETCH_BLOCK, HUB_BLOCK, MEMBER_BLOCK = 65_536, 128, 256
U64 = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = (x ^ (x >> U64(31))) * U64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> U64(29))) * U64(0xD6E8FEB86659FD93)
    return x ^ (x >> U64(32))


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def shingle_sets(k: int) -> Callable[[bytes | None], np.ndarray]:
    """A function from a text's UTF-8 bytes to its sorted distinct shingle hashes."""
    seen, odd = worker_cache("word hashes", _Hashes), [U64((2 * i + 1) * 0xA24BAED4963EE407 % (1 << 64)) for i in range(k)]

    def one(text: bytes | None) -> np.ndarray:
        tokens = text.lower().split() if text else []
        if not tokens:
            return np.empty(0, U64)
        if len(seen) > CACHED:
            seen.clear()
        w = np.fromiter(map(seen.__getitem__, tokens), U64, len(tokens))
        with np.errstate(over="ignore"):
            if len(w) < k:
                tail = U64(len(w))
                for x in w:
                    tail = _mix(np.array([tail * U64(31) + x]))[0]
                return np.array([tail], U64)
            total = np.zeros(len(w) - k + 1, U64)
            for i in range(k):
                part = w[i : len(w) - k + 1 + i]
                total += _mix(part + U64(i)) * odd[i]
            return np.unique(_mix(total))

    return one


def signer(bands: int = BANDS, rows: int = ROWS) -> Callable[[np.ndarray], np.ndarray]:
    """A function from a set to its band hashes (int64)."""
    bins = bands * rows
    fixed = np.random.default_rng(7_919)
    order = fixed.random((bins, bins)).argsort(axis=1).argsort(axis=1)  # rank of each bin as a lender, for each bin
    edges = np.array([(i << 64) // bins for i in range(bins)], dtype=U64)
    odd = fixed.integers(0, 1 << 63, rows, dtype=np.int64).astype(U64) * U64(2) + U64(1)
    names = _mix(np.arange(1, bands + 1, dtype=U64))

    def sign(values: np.ndarray) -> np.ndarray:
        at = np.searchsorted(values, edges)
        filled = at < np.append(at[1:], len(values))
        lender = np.arange(bins)
        if not filled.all():
            empty = np.flatnonzero(~filled)
            lender[empty] = np.where(filled, order[empty], bins).argmin(axis=1)
        least = values[at[lender]]
        with np.errstate(over="ignore"):
            return _mix((_mix(least).reshape(bands, rows) * odd).sum(axis=1, dtype=U64) + names).view(np.int64)

    return sign


def signatures(docs: DataFrame, k: int) -> DataFrame:
    """doc_id, n (set size), d1, d2 (128-bit digest of the set, null if empty), bands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, sign = shingle_sets(k), signer()
        for batch in batches:
            n, d1, d2, bands = [], [], [], []
            for text in batch.column(1).cast(pa.binary()):
                s = sets(text.as_py())
                n.append(len(s))
                if len(s):
                    digest = xxhash.xxh3_128_intdigest(s.tobytes())
                    d1.append((digest >> 64) - (1 << 63))
                    d2.append((digest & ((1 << 64) - 1)) - (1 << 63))
                    bands.append(sign(s))
                else:
                    d1.append(None)
                    d2.append(None)
                    bands.append(None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(d1, pa.int64()), pa.array(d2, pa.int64()), pa.array(bands, pa.list_(pa.int64()))], names=["doc_id", "n", "d1", "d2", "bands"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n long, d1 long, d2 long, bands array<long>")


def sketcher(bits: int = SKETCH_BITS) -> Callable[[np.ndarray], list[int]]:
    """A function from a set to one bit of each of ``bits`` independent minima, in 64-bit words: sets of similarity j agree in (1 + j) / 2 of the bits.
    Minima are taken of 32-bit products, which a processor makes several at a time, in blocks that stay in its cache."""
    odd = np.random.default_rng(104_729).integers(0, 1 << 31, bits, dtype=np.int64).astype(np.uint32) * np.uint32(2) + np.uint32(1)

    def sketch(values: np.ndarray) -> list[int]:
        high, least = (values >> U64(32)).astype(np.uint32), np.empty(bits, np.uint32)
        step = min(bits, max(1, SKETCH_BLOCK // len(high)))
        turned = np.empty((step, len(high)), np.uint32)
        with np.errstate(over="ignore"):
            for i in range(0, bits, step):
                part = odd[i : i + step]
                np.multiply(part[:, None], high[None, :], out=turned[: len(part)]).min(axis=1, out=least[i : i + step])
            out = (_mix(least.astype(U64)) & U64(1)).astype(bool)
        return np.packbits(out).view(">i8").astype(np.int64).tolist()

    return sketch


def full_sets(docs: DataFrame, k: int) -> DataFrame:
    """v (doc_id), hashes: whole sets, for confirmation, and their sketch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, sketch = shingle_sets(k), sketcher()
        for batch in (b.slice(at, 1000) for b in batches for at in range(0, b.num_rows, 1000)):
            out = [sets(text.as_py()) for text in batch.column(1).cast(pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x.view(np.int64) for x in out], pa.list_(pa.int64())), pa.array([sketch(x) if len(x) else None for x in out], pa.list_(pa.int64()))], names=["v", "hashes", "sketch"])

    return docs.mapInArrow(run, "v long, hashes array<long>, sketch array<long>")


def _words(prefix: str) -> list[Column]:
    """The words of ``sketch`` as columns that are never null: for each pair that a join makes, array cells with their checks would be too much code for the JVM to compile."""
    return [F.coalesce(F.get("sketch", F.lit(i)), F.lit(0).cast("long")).alias(f"{prefix}{i}") for i in range(SKETCH_BITS // 64)]


def _most(percent: int, slack: float | None) -> int:
    """In how many bits two sketches may differ: as many as those of sets at the threshold do, and ``slack`` standard deviations more."""
    p = (1 + percent / 100) / 2
    return SKETCH_BITS if slack is None else math.ceil(SKETCH_BITS * (1 - p) + slack * math.sqrt(SKETCH_BITS * p * (1 - p)))


def _met_by_one(known: DataFrame, hubs: DataFrame, sets: DataFrame, percent: int, slack: float | None) -> DataFrame:
    """a, b: members of ``known`` and their bucket's one hub that may reach the threshold, in different components."""
    differ = sum(F.bit_count(F.col(f"w{i}").bitwiseXOR(F.col(f"hub_w{i}"))) for i in range(SKETCH_BITS // 64))
    near = F.expr(f"100 * least(n, hub_n) >= {percent} * greatest(n, hub_n)") & (F.lit(True) if slack is None else differ <= _most(percent, slack))
    left = known.join(sets.select("v", *_words("w")), "v")
    right = hubs.join(sets.select(F.col("v").alias("hub"), *_words("hub_w")), "hub").withColumnRenamed("key", "hub_key")
    return left.join(right, (F.col("key") == F.col("hub_key")) & (F.col("c") != F.col("hub_c")) & near).select(F.least("hub", "v").alias("a"), F.greatest("hub", "v").alias("b"))


def _met_by_many(known: DataFrame, hubs: DataFrame, sets: DataFrame, percent: int, slack: float | None) -> DataFrame:
    """The same where buckets have many hubs: blocks of hubs meet blocks of members, so a join makes a row for each two blocks and not for each pair, and sketches are compared by arrays."""
    most = _most(percent, slack)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = [(c.values.to_numpy(zero_copy_only=False), c.offsets.to_numpy()) for c in batch.columns]
            for at in range(batch.num_rows):
                v, n, c, w, hub, hub_n, hub_c, hub_w = (x[o[at] : o[at + 1]] for x, o in lists)
                fit = (hub_c[:, None] != c) & (100 * np.minimum(hub_n[:, None], n) >= percent * np.maximum(hub_n[:, None], n))
                if slack is not None and fit.any():
                    differ, theirs, mine = np.zeros(fit.shape, np.uint16), np.ascontiguousarray(hub_w.view(U64).reshape(len(hub), -1).T), np.ascontiguousarray(w.view(U64).reshape(len(v), -1).T)
                    for x, y in zip(theirs, mine, strict=True):
                        differ += np.bitwise_count(x[:, None] ^ y)
                    fit &= differ <= most
                i, j = np.nonzero(fit)
                if len(i):
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(hub[i], v[j])), pa.array(np.maximum(hub[i], v[j]))], names=["a", "b"])

    def blocks(rows: DataFrame, part: Column, key: str, names: dict[str, str]) -> DataFrame:
        own = rows.join(sets.select("v", "sketch"), "v").groupBy("key", part.alias("part")).agg(F.collect_list(F.struct("v", "n", "c", "sketch")).alias("x"))
        return own.select(F.col("key").alias(key), *[F.col(f"x.{old}").alias(new) for old, new in names.items()], F.flatten("x.sketch").alias(f"{names['v']}_w"))

    left = blocks(known, F.expr(f"pmod(xxhash64(v), ceil(members / {MEMBER_BLOCK}.0D))"), "key", {"v": "v", "n": "n", "c": "c"})
    leads = hubs.select("key", F.col("hub").alias("v"), F.col("hub_n").alias("n"), F.col("hub_c").alias("c"), "nth")
    right = blocks(leads, F.expr(f"(nth - 1) div {HUB_BLOCK}"), "hub_key", {"v": "hub", "n": "hub_n", "c": "hub_c"})
    met = left.join(right, F.col("key") == F.col("hub_key"))
    return met.select("v", "n", "c", "v_w", "hub", "hub_n", "hub_c", "hub_w").mapInArrow(run, "a long, b long")


def _confirmed(edges: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The a, b of ``edges`` whose sets reach the threshold."""
    one = edges.join(sets.select(F.col("v").alias("b"), F.col("hashes").alias("hb")), "b")
    two = one.join(sets.select(F.col("v").alias("a"), F.col("hashes").alias("ha")), "a")
    common = two.select("a", "b", F.size(F.array_intersect("ha", "hb")).cast("long").alias("c"), (F.size("ha") + F.size("hb")).cast("long").alias("t"))
    return cut(common.where(100 * F.col("c") >= percent * (F.col("t") - F.col("c"))).select("a", "b").distinct(), "links")


def _of_one_document(usable: DataFrame, classes: DataFrame) -> DataFrame:
    """a, b: each doc_id with more than one set and the representatives of its sets."""
    several = usable.groupBy("doc_id").agg(*[f(c).alias(f"{f.__name__}_{c}") for f in (F.min, F.max) for c in ("d1", "d2")]).where("min_d1 <> max_d1 or min_d2 <> max_d2").select("doc_id")
    own = usable.join(cut(several, "several-sets"), "doc_id").select("doc_id", "d1", "d2").distinct().join(classes, ["d1", "d2"])
    return cut(own.where("doc_id <> v").select(F.col("v").alias("a"), F.col("doc_id").alias("b")).distinct(), "one-document")


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, slack: float | None = SKETCH_SLACK) -> DataFrame:
    """docs: doc_id, text. Returns doc_id, n_shingles, component_id (smallest doc_id reachable), kept; one row per input row, as a written table."""
    with temporary(docs.sparkSession) as keep:
        return keep(cut(_near_duplicates(docs, k, percent, slack), "near-duplicates"))


def _near_duplicates(docs: DataFrame, k: int, percent: int, slack: float | None) -> DataFrame:
    rows = cut(signatures(docs, k), "signatures")
    usable = rows.where("n > 0 and doc_id is not null")
    classes = cut(usable.groupBy("d1", "d2").agg(F.min("doc_id").alias("v"), F.first("n").alias("n"), F.first("bands").alias("bands")), "classes")
    members = classes.select(F.explode("bands").alias("key"), "v", "n")
    shared = cut(members.groupBy("key").agg(F.count(F.lit(1)).alias("size")).where("size > 1"), "buckets")
    members = cut(members.join(shared, "key"), "bucket-members")
    discard(shared)
    named = members.groupBy("v").agg(F.sum("size").alias("weight"))  # what shares many buckets is near the middle of its group
    texts = docs.select(F.col("doc_id").cast("long").alias("v"), "text").join(named.select("v").hint("merge"), "v", "left_semi")
    sets = cut(full_sets(texts, k), "sets")
    weighed = cut(members.drop("size").join(named, "v"), "members")
    discard(members)
    members = weighed
    tested, hubs_each, turn = None, 1, 0
    links = _of_one_document(usable, classes)
    labels = None if links.isEmpty() else components(links)
    while True:  # what is left of each bucket: members that haven't been its hub, in more than one component
        known = members.withColumn("c", F.col("v")) if labels is None else members.join(labels, F.col("v") == F.col("vertex"), "left").withColumn("c", F.coalesce("component", "v")).drop("vertex", "component")
        mixed = cut(known.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.count(F.lit(1)).alias("members")).where("lo < hi").select("key", "members"), "mixed")
        known = cut(known.join(mixed, "key"), "unresolved")
        discard(mixed, members)
        if known.isEmpty():
            break
        if turn < CENTRAL_ROUNDS:  # first the members in the middle, which link with most
            able = known
        else:  # then all that are outside the bucket's largest component
            largest = known.groupBy("key", "c").agg(F.count(F.lit(1)).alias("size")).groupBy("key").agg(F.max(F.struct("size", "c")).alias("most")).select("key", F.col("most.c").alias("main"))
            able = known.join(largest, "key").where("c <> main")
            hubs_each = HUBS * 4 ** (turn - CENTRAL_ROUNDS)
        ranked = able.withColumn("nth", F.row_number().over(Window.partitionBy("key").orderBy(F.desc("weight"), "v"))).where(F.col("nth") <= hubs_each)
        hubs = cut(ranked.select("key", F.col("v").alias("hub"), F.col("n").alias("hub_n"), F.col("c").alias("hub_c"), "nth"), "next-hubs")
        pairs = (_met_by_one if turn < CENTRAL_ROUNDS else _met_by_many)(known, hubs, sets, percent, slack).distinct()
        pairs = cut(pairs if tested is None else pairs.join(tested, ["a", "b"], "left_anti"), "candidates")
        tested = pairs if tested is None else tested.unionByName(pairs)
        found = _confirmed(pairs, sets, percent)
        if labels is None or not found.isEmpty():
            more = cut(links.unionByName(found), "all-links")
            discard(links, labels)
            links, labels = more, components(more)
        discard(found)
        members = cut(known.join(hubs.select("key", F.col("hub").alias("v")), ["key", "v"], "left_anti").drop("c", "members"), "members")
        discard(known, hubs)
        turn += 1
    labels = labels if labels is not None else components(rows.select(F.col("doc_id").alias("a"), F.col("doc_id").alias("b")).where(F.lit(False)))
    discard(members, sets, links)
    own = classes.select("d1", "d2", "v").join(labels, F.col("v") == F.col("vertex"), "left").select("d1", "d2", F.coalesce("component", "v").alias("c"))
    out = rows.drop("bands").join(cut(own, "class-components"), ["d1", "d2"], "left")
    shared = out.withColumn("component_id", F.when(F.col("doc_id").isNotNull(), F.coalesce("c", "doc_id")))
    return shared.select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), k=3, percent=85)


OP2_SQL = r"""
WITH RECURSIVE
docs AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [list_aggregate(w, 'string_agg', ' ')]
         ELSE list_distinct([w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] for i in range(1, len(w) - 1)]) END AS s FROM docs),
flat AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM sets),
pairs AS (SELECT a.doc_id AS x, b.doc_id AS y FROM flat a JOIN flat b ON a.g = b.g AND a.doc_id < b.doc_id
          GROUP BY 1, 2 HAVING 100 * count(*) >= 85 * (any_value(a.n) + any_value(b.n) - count(*))),
links AS (SELECT x, y FROM pairs UNION ALL SELECT y, x FROM pairs),
reach AS (SELECT doc_id AS v, doc_id AS c FROM docs UNION SELECT l.y, r.c FROM reach r JOIN links l ON l.x = r.v AND r.c < l.y),
comp AS (SELECT v, min(c) AS c FROM reach GROUP BY v)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, c.c AS component_id, s.doc_id = c.c AS kept FROM sets s JOIN comp c ON c.v = s.doc_id
"""
