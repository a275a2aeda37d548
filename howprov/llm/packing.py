"""Packing by cutting-stock column generation.

Every document is its token ids and an end id. Full ``capacity`` stretches become sequences of their own; what remains of a document is
an item. Items are counted by size class (``grain`` tokens). A linear program over this histogram chooses patterns, the contents of
one sequence by class; its columns are priced by a knapsack dynamic program. Rounded-down pattern counts, and first-fit-decreasing patterns
for what the rounding leaves, are dealt to the items ranked in their class. As classes round sizes down, a
sequence may run over: the overhang is cut off. Overhangs and items under one grain are strung together and cut at ``capacity``.
Only the last sequence of each of these strings is padded.

The program sees at most capacity / grain numbers, so the driver's work doesn't grow with the input. Ranks and strings are
made in bins of bounded size. Null text is empty and has just the end id. Rows with the same doc_id
are packed as often as they occur; a null doc_id is a value like any other. An empty table has no pieces.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, running_start, table, worker_cache

CAPACITY, GRAIN, END_ID = 4096, 32, 2
TOKENIZER = "word_bpe_49k.json"
#: So many distinct words keep their ids in a worker's memory.
CACHED = 100_000
#: So many new words at most go to the merges in one call, and to the whole tokenizer, which takes more memory for a word.
MERGED, WHOLE = 40_000, 20_000
#: Texts of about so many bytes share one look at their distinct words.
TOGETHER = 8 << 20
#: About so many tokens go into one string of overhangs.
STRING_TOKENS = 64 * CAPACITY


#: What the tokenizer's normaliser and splitter do to words of these characters, said in our own patterns; words stand on lines.
PLAIN_WORD, PLAIN_LINES = re.compile("[!-~À-ÖØ-öø-ÿ]+"), re.compile("[\n!-~À-ÖØ-öø-ÿ]*")
PLAIN_PARTS = re.compile("\n|'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\na-z0-9ß-öø-ÿ]+")
SPLITTER = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


#: The bytes of such words that aren't their own letter in a byte-level vocabulary; they are numbered from 256 on, after the 33 below and the blank.
ODD_BYTE = re.compile("[\x7f-\xa0\xad]")
ODD_LETTER = {chr(b): chr(256 + 33 + i) for i, b in enumerate((*range(0x7F, 0xA1), 0xAD))}


class Known(dict):
    """Entries that stay and, in ``now``, those of the texts at hand."""

    def __init__(self, *entries):
        super().__init__(*entries)
        self.now = {}

    def __missing__(self, key):
        return self.now[key]


class WordIds(Known):
    """Ids of white-space-free words as little-endian bytes, ``width`` each; merges never cross white space, so a text's ids are its words' ids in turn.

    The first CACHED words stay; further ones are known for the texts at hand only. Words of plain letters, digits and signs are cut into
    the tokenizer's parts here and meet its merges alone, without the normaliser and splitter that take most of its time; all others go the whole way.
    Most parts of new words are known: the first CACHED distinct ones stay too, and of a call's others each is merged once. ``gap`` stands between ids where texts of them are cut:
    no id's last byte is 255.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        super().__init__({b"": b""})
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        tokenizer = Tokenizer.from_str(json.dumps(spec))
        self.encode, self.width = tokenizer.encode, 2 if tokenizer.get_vocab_size() <= 0xFF00 else 4
        self.gap = b"\xff" * self.width
        self.parts = Known({"\n": self.gap})
        self.merge = None
        model, steps = spec["model"], (spec.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
        kinds = [x.get("type") for x in (spec.get("normalizer") or {}).get("normalizers") or []]
        if kinds == ["NFC", "Replace", "Lowercase"] and [x.get("type") for x in steps] == ["Split", "ByteLevel"] and steps[0]["pattern"] == {"Regex": SPLITTER} and model["type"] == "BPE" and model.get("end_of_word_suffix"):
            self.merge = Tokenizer.from_str(json.dumps(spec | {"normalizer": None, "pre_tokenizer": {"type": "WhitespaceSplit"}})).encode_batch_fast
            self.last = np.zeros(tokenizer.get_vocab_size(), bool)  # ids that end a part
            self.last[[i for w, i in model["vocab"].items() if w.endswith(model["end_of_word_suffix"])]] = True

    def of(self, distinct: list[bytes]) -> list[bytes]:
        """The ids of different words, in turn."""
        ids = list(map(self.get, distinct))
        new = [w for w, known in zip(distinct, ids, strict=True) if known is None]
        if not new:
            return ids
        self.learn(new)
        return [self.now[w] if known is None else known for w, known in zip(distinct, ids, strict=True)]

    def learn(self, new: list[bytes]) -> None:
        """Thousands of new words in one call."""
        self.now = {}
        for i in range(0, len(new), MERGED):
            words = new[i : i + MERGED]
            lines = b"\n".join(words).decode()
            if self.merge is not None and PLAIN_LINES.fullmatch(lines):
                self._learn_plain(words, lines)
                continue
            texts = lines.split("\n")
            plain = [self.merge is not None and PLAIN_WORD.fullmatch(t) is not None for t in texts]
            if any(plain):
                self._learn_plain([w for w, p in zip(words, plain, strict=True) if p], "\n".join(t for t, p in zip(texts, plain, strict=True) if p))
            rest = [(w, t) for w, t, p in zip(words, texts, plain, strict=True) if not p]
            for k in range(0, len(rest), WHOLE):
                self._learn(*map(list, zip(*rest[k : k + WHOLE], strict=True)))
        if len(self) < CACHED:
            self.update(self.now)

    def _cut(self, ids: np.ndarray, at: np.ndarray) -> list[bytes]:
        """The ids between successive places of ``at``, which begins with 0 and ends with their number."""
        return np.insert(ids.astype(f"<u{self.width}"), at[1:-1], np.array((1 << 8 * self.width) - 1, f"<u{self.width}")).tobytes().split(self.gap)

    def _learn_plain(self, words: list[bytes], lines: str) -> None:
        """A word's ids are those of its parts in turn."""
        parts = PLAIN_PARTS.findall(lines.lower())
        new = list(set(parts).difference(self.parts))
        if new:
            self.parts.now = dict(zip(new, self._merged(" ".join(new)), strict=True))
            if len(self.parts) < CACHED:
                self.parts.update(self.parts.now)
        self.now.update(zip(words, b"".join(map(self.parts.__getitem__, parts)).split(self.gap), strict=True))

    def _merged(self, spaced: str) -> list[bytes]:
        """The ids of parts with a blank between them; an id that ends a part says where the next one begins."""
        letters = spaced.encode().decode("latin-1")
        letters = letters if spaced.isascii() else ODD_BYTE.sub(lambda m: ODD_LETTER[m[0]], letters)
        ids = np.array(self.merge([letters], add_special_tokens=False)[0].ids, np.int64)
        return self._cut(ids, np.append(0, np.flatnonzero(self.last[ids]) + 1))

    def _learn(self, words: list[bytes], texts: list[str]) -> None:
        """Each id belongs to the word that its offset lies in."""
        encoding = self.encode(" ".join(texts), add_special_tokens=False)
        ends = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
        owner = np.searchsorted(ends, np.fromiter((a for a, _ in encoding.offsets), np.int64, len(encoding.ids)), "right")
        if words:
            self.now.update(zip(words, self._cut(np.array(encoding.ids, np.int64), np.searchsorted(owner, np.arange(len(words) + 1))), strict=True))


def word_ids(path: str) -> WordIds:
    return worker_cache(f"word ids {path}", lambda: WordIds(path))


def text_ids(words: WordIds, texts: pa.Array) -> pa.Array:
    """The bytes of each text's ids and the end id; null text is empty. A distinct word of all texts is looked up once, and Arrow lays out the ids."""
    split = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
    coded = split.flatten().dictionary_encode()
    distinct = coded.dictionary.cast(pa.binary()).to_numpy(zero_copy_only=False).tolist()  # to_pylist takes ten times as long
    ends = np.cumsum(split.value_lengths().to_numpy(), dtype=np.int64)
    codes = np.insert(coded.indices.to_numpy(), ends, len(distinct))
    ids = pa.array([*words.of(distinct), END_ID.to_bytes(words.width, "little")], pa.binary()).take(pa.array(codes))
    _, offsets, values = ids.buffers()
    at = np.frombuffer(offsets, np.int32)[np.append(0, ends + np.arange(1, len(ends) + 1))]
    return pa.Array.from_buffers(pa.binary(), len(texts), [None, pa.py_buffer(at), values])


def document_ids(path: str) -> Callable[[list[bytes | None]], list[bytes]]:
    """A function from texts' UTF-8 bytes (or None) to the bytes of their ids and the end id."""
    words = word_ids(path)
    return lambda texts: text_ids(words, pa.array(texts, pa.binary()).cast(pa.string())).to_pylist()


def _tokenizer_path(name: str) -> str:
    if "/" in name:
        return name
    from howprov import _tokenizer_assets

    return _tokenizer_assets.path(name)


def tokenised(docs: DataFrame, tokenizer: str) -> DataFrame:
    """doc_id, doc_tokens (long), ids (binary: 32-bit, or 16-bit where the vocabulary allows)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = word_ids(_tokenizer_path(tokenizer))
        for batch in batches:
            texts = batch.column(1).cast(pa.string())
            size = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(), dtype=np.int64)
            at = 0
            while at < len(texts):
                end = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + TOGETHER, "right")))
                ids = text_ids(words, texts[at:end])
                yield pa.RecordBatch.from_arrays([batch.column(0)[at:end], pc.divide(pc.binary_length(ids).cast(pa.int64()), words.width), ids], names=["doc_id", "doc_tokens", "ids"])
                at = end

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, doc_tokens long, ids binary")


def _best_pattern(value: np.ndarray, units: int) -> tuple[float, np.ndarray]:
    """Unbounded knapsack: the multiset of classes 1..units of total size <= units with the greatest value (value[0] is unused)."""
    best, last = np.zeros(units + 1), np.zeros(units + 1, int)
    for c in range(1, units + 1):
        gain = best[c - 1 :: -1][:c] + value[1 : c + 1]  # class u leaves c - u
        u = int(gain.argmax()) + 1
        best[c], last[c] = (gain[u - 1], u) if gain[u - 1] > best[c - 1] else (best[c - 1], 0)
    pattern, c = np.zeros(units + 1, int), units
    while c > 0:
        u = last[c]
        if u:
            pattern[u] += 1
        c -= u or 1
    return best[units], pattern


def _inverted(matrix: np.ndarray) -> np.ndarray:
    """Gauss-Jordan elimination with row exchanges."""
    n = len(matrix)
    both = np.hstack([matrix.astype(float), np.eye(n)])
    for i in range(n):
        top = i + int(np.abs(both[i:, i]).argmax())
        both[[i, top]] = both[[top, i]]
        both[i] /= both[i, i]
        factor = both[:, i].copy()
        factor[i] = 0
        both -= factor[:, None] * both[i]
    return both[:, n:]


def cutting_stock(demand: np.ndarray, units: int, gap: float = 1e-3) -> tuple[list[tuple[np.ndarray, int]], float]:
    """demand[u]: items of class u (u >= 1). Returns patterns with their counts, which cover the demand exactly, and the program's value.

    Column generation with the revised simplex method; it ends at optimality or when the dual bound is within ``gap``.
    """
    sizes = [u for u in range(1, units + 1) if demand[u] > 0]
    if not sizes:
        return [], 0.0
    m, need = len(sizes), demand[sizes].astype(float)
    basis = np.zeros((m, m))
    for i, u in enumerate(sizes):
        basis[i, i] = units // u
    inverse = np.diag(1.0 / basis.diagonal())
    x = (inverse * need).sum(axis=1)  # plain sums: a linear-algebra library's threads may block in a driver
    for step in range(40 * m + 200):
        dual = inverse.sum(axis=0)  # all costs are 1
        value = np.zeros(units + 1)
        value[sizes] = np.maximum(dual, 0.0)
        best, pattern = _best_pattern(value, units)
        if best <= 1 + 1e-9 or x.sum() * (1 - 1 / best) <= gap * x.sum():
            break
        column = pattern[sizes].astype(float)
        way = (inverse * column).sum(axis=1)
        ratio = np.where(way > 1e-9, x / np.where(way > 1e-9, way, 1), np.inf)
        out = int(ratio.argmin())
        basis[:, out] = column
        if step % 50 == 49:
            inverse = _inverted(basis)
        else:
            inverse[out] /= way[out]
            rest = way.copy()
            rest[out] = 0
            inverse -= rest[:, None] * inverse[out]
        x = np.maximum((inverse * need).sum(axis=1), 0.0)
    value, left, plan = float(x.sum()), demand.astype(int).copy(), []
    left[0] = 0
    for i in np.argsort(-x):
        pattern = np.zeros(units + 1, int)
        pattern[sizes] = np.round(basis[:, i]).astype(int)
        fits = min((left[u] // pattern[u] for u in np.flatnonzero(pattern)), default=0)
        count = int(min(np.floor(x[i] + 1e-7), fits))
        if count > 0:
            plan.append((pattern, count))
            left -= pattern * count
    return plan + _first_fit(left, units), value


def _first_fit(left: np.ndarray, units: int) -> list[tuple[np.ndarray, int]]:
    """Packs the items that rounding leaves: each pattern takes the largest that still fits, and is used as long as its items last."""
    plan = []
    left = left.copy()
    while left.any():
        pattern, room = np.zeros(units + 1, int), units
        for u in range(units, 0, -1):
            take = min(left[u], room // u)
            pattern[u], room = take, room - take * u
        count = int(min(left[u] // pattern[u] for u in np.flatnonzero(pattern)))
        plan.append((pattern, count))
        left -= pattern * count
    return plan


def _slots(plan: list[tuple[np.ndarray, int]]) -> list[tuple[int, int, int, int, int, int]]:
    """class, first rank, end rank, items of the class in one sequence, first sequence, place among the sequence's items."""
    rows, used, base = [], {}, 0
    for pattern, count in plan:
        place = 0
        for u in np.flatnonzero(pattern)[::-1]:
            n = int(pattern[u])
            at = used.get(int(u), 0)
            rows.append((int(u), at, at + n * count, n, base, place))
            used[int(u)] = at + n * count
            place += n
        base += count
    return rows


def place(items: DataFrame, capacity: int = CAPACITY, grain: int = GRAIN) -> DataFrame:
    """uid, doc_tokens of each document to uid, start, length, kind, s1, s2, offset; (kind, s1, s2) names a sequence."""
    spark = items.sparkSession
    cols = ["uid", "start", "length", "kind", "s1", "s2", "offset"]
    zero = F.lit(0).cast("long")
    whole = items.where(F.col("doc_tokens") >= capacity).withColumn("s2", F.explode(F.sequence(zero, F.expr(f"doc_tokens div {capacity}") - 1)))
    item = items.select("uid", F.expr(f"(doc_tokens div {capacity}) * {capacity}").alias("start"), (F.col("doc_tokens") % capacity).alias("length")).where("length > 0")
    item = item.withColumn("u", F.expr(f"length div {grain}"))
    counted = item.where("u > 0").groupBy("u").count().collect()  # at most capacity / grain rows
    units = capacity // grain
    demand = np.zeros(units + 1, int)
    for row in counted:
        demand[row["u"]] = row["count"]
    plan, _ = cutting_stock(demand, units)
    slots = spark.createDataFrame(_slots(plan) or [(0, 0, 0, 1, 0, 0)], "u2 long, lo long, hi long, each long, base long, place long")
    ranked = running_start(item.where("u > 0").withColumn("one", F.lit(1).cast("long")), ["u"], F.md5(F.col("uid").cast("string")), ["uid"], "one", "rank")
    slotted = ranked.join(F.broadcast(slots), (F.col("u") == F.col("u2")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
    slotted = slotted.withColumn("s2", F.expr("base + (rank - lo) div each")).withColumn("place", F.expr("place + (rank - lo) % each"))
    before = Window.partitionBy("s2").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)  # at most capacity / grain items
    laid = cut(slotted.withColumn("offset", F.coalesce(F.sum("length").over(before), zero)).select("uid", "start", "length", "s2", "offset"), "laid")
    fitted = laid.withColumn("fits", F.least("length", F.greatest(capacity - F.col("offset"), zero)))
    kept = fitted.where("fits > 0").select("uid", "start", F.col("fits").alias("length"), F.lit(1).alias("kind"), zero.alias("s1"), "s2", "offset")
    over = fitted.where("fits < length").select("uid", (F.col("start") + F.col("fits")).alias("start"), (F.col("length") - F.col("fits")).alias("length"))
    loose = cut(over.unionByName(item.where("u = 0").select("uid", "start", "length")), "loose")
    total = loose.agg(F.sum("length")).first()[0] or 0
    strings = max(1, int(total // STRING_TOKENS))
    strung = loose.withColumn("s1", F.pmod(F.xxhash64("uid", "start"), F.lit(strings)))
    along = Window.partitionBy("s1").orderBy("uid", "start").rowsBetween(Window.unboundedPreceding, -1)
    strung = strung.withColumn("at", F.coalesce(F.sum("length").over(along), zero))
    strung = strung.withColumn("s2", F.explode(F.sequence(F.expr(f"at div {capacity}"), F.expr(f"(at + length - 1) div {capacity}"))))
    low, high = F.greatest(F.col("at"), F.col("s2") * capacity), F.least(F.col("at") + F.col("length"), (F.col("s2") + 1) * capacity)
    tied = strung.select("uid", (F.col("start") + low - F.col("at")).alias("start"), (high - low).alias("length"), F.lit(2).alias("kind"), "s1", "s2", (low - F.col("s2") * capacity).alias("offset"))
    full = whole.select("uid", (F.col("s2") * capacity).alias("start"), F.lit(capacity).cast("long").alias("length"), F.lit(0).alias("kind"), F.col("uid").alias("s1"), "s2", zero.alias("offset"))
    return full.unionByName(kept).unionByName(tied).select(*cols)


def pack(docs: DataFrame, tokenizer: str = TOKENIZER, capacity: int = CAPACITY, grain: int = GRAIN) -> DataFrame:
    """docs: doc_id, text. Returns doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset; one row per piece.

    Texts are tokenised once; the ids are written with a row number, and meet their pieces by it.
    """
    rows = cut(tokenised(docs, tokenizer).withColumn("uid", F.monotonically_increasing_id()), "token-ids")
    pieces = cut(place(rows.select("uid", "doc_tokens"), capacity, grain), "pieces")
    group = ["kind", "s1", "s2"]
    heads = pieces.where("offset = 0").select(*group).withColumn("one", F.lit(1).cast("long"))
    ids = running_start(heads, [], F.md5(F.concat_ws(":", *group)), group, "one", "sequence_id").select(*group, "sequence_id")
    per_doc = pieces.join(ids, group).groupBy("uid").agg(F.collect_list(F.struct("start", "length", "sequence_id", "offset")).alias("pieces"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (b.slice(at, 500) for b in batches for at in range(0, b.num_rows, 500)):
            out = []
            for doc, n, ids, parts in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if len(ids) == 2 * n:
                    ids = np.frombuffer(ids, "<u2").astype("<u4").tobytes()
                for p in parts:
                    out.append((doc, p["start"], p["length"], zlib.crc32(ids[4 * p["start"] : 4 * (p["start"] + p["length"])]), n, p["sequence_id"], p["offset"]))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*out) if out else [[]] * 7)], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return rows.join(per_doc, "uid").select("doc_id", "doc_tokens", "ids", "pieces").mapInArrow(run, schema)


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
