"""Toxicity: Levenshtein automata run against a lexicon trie, with contexts that tell quotation from abuse.

The lexicon is learned from a bounded sample of labelled rows: a term must turn up in many different surroundings of toxic
texts (copies of one text count once) and hardly in others. A text's words are run against the trie of terms: the word's
automaton accepts all strings within an edit distance, the trie prunes what no term starts with, so misspelled terms are
found without comparing with each term. A window around a hit decides how much it counts: between quotation marks, on a quoted line or next to
words of report it is a mention. Logistic regression turns the sums into a score.

Only texts and labels are used; rows whose crc32(doc_id as text) mod 3 is 1 are held out from every part of the fit. Null and
empty texts get the score of a text without hits. Each input row gets one result row, repeated rows too; a null doc_id counts as held out = false
and is never learned from. Without toxic labels the lexicon is empty and every score is the share of toxic labels, at most 0.5.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

#: Parameters of the fit: labelled rows, different surroundings that a term needs in toxic texts, its evidence (standard score) and log odds.
SAMPLE_ROWS, LEAST_SURROUNDINGS, LEAST_EVIDENCE, LEAST_ODDS = 20_000, 3, 3.0, 2.0
THRESHOLD = 0.7
CACHED = 300_000
WINDOW = 5
WORD = re.compile(r"[^\W_]+")
QUOTES = (('"', '"'), ("“", "”"), ("«", "»"), ("„", "“"))
REPORT = frozenset("said says called calls quote quoted quotes word term insult slur wrote writes means nannte sagte dijo dit".split())


@dataclass
class Node:
    """A trie node: children by character, and the index of the term that ends here."""

    next: dict[str, Node] = field(default_factory=dict)
    term: int = -1


def trie(terms: list[str]) -> Node:
    root = Node()
    for i, term in enumerate(terms):
        at = root
        for c in term:
            at = at.next.setdefault(c, Node())
        at.term = i
    return root


def allowed_edits(term: str) -> int:
    """Short words have too many neighbours for edits."""
    return 0 if len(term) < 5 else 1 if len(term) < 11 else 2


def matches(root: Node, word: str, edits: int) -> list[tuple[int, int]]:
    """(term, distance) of all terms within ``edits`` of word. Bit i of level e is set when word[:i] is reached with e edits."""
    where: dict[str, int] = {}
    for i, c in enumerate(word):
        where[c] = where.get(c, 0) | 1 << i
    whole, mask, found = 1 << len(word), (2 << len(word)) - 1, []
    start = [0] * (edits + 1)
    for e in range(edits + 1):
        start[e] = (2 << e) - 1 & mask
    stack = [(root, start)]
    while stack:
        node, levels = stack.pop()
        if node.term >= 0:
            for e, bits in enumerate(levels):
                if bits & whole:
                    found.append((node.term, e))
                    break
        for c, child in node.next.items():
            chi, new = where.get(c, 0), []
            for e, bits in enumerate(levels):
                moved = (bits & chi) << 1
                if e:
                    moved |= levels[e - 1] | levels[e - 1] << 1 | new[e - 1] << 1
                new.append(moved & mask)
            if any(new):
                stack.append((child, new))
    return found


def letters_of(word: str) -> int:
    """The set of a word's letters as bits, by code point modulo 64: each edit adds at most one bit and takes at most one away."""
    bits = 0
    for c in word:
        bits |= 1 << (ord(c) & 63)
    return bits


def _may_be_near(letters: int, others: list[int], edits: int) -> bool:
    """False if ``letters`` differ from each of the others by more than ``edits`` allow."""
    for o in others:
        if (o & ~letters).bit_count() <= edits and (letters & ~o).bit_count() <= edits:
            return True
    return False


#: Which part of a term stands whole in a word.
HEAD, TAIL, MIDDLE = 0, 1, 2


class _Lookup(dict):
    """A word as it stands in a text -> (term, distance) of the term nearest to it in lower case, or None; ``ignored`` words are never misspellings.

    Of a term cut into edits + 1 parts, one stays whole in any misspelling. Where it is the first, the word's automaton runs from the
    trie node behind that part only; where it is the last, from the node of a trie of terms read backwards; a middle part names its terms.
    Each term is found with its true distance by the part that the best alignment leaves whole. Tries are kept by length of the word, each with
    terms of lengths in reach only, and an automaton starts where the letters of a term in the trie allow a match.
    """

    def __init__(self, terms: list[str], ignored: frozenset[str]):
        super().__init__()
        self.terms, self.ignored = terms, ignored
        self.exact = {t: i for i, t in enumerate(terms)}
        slices: dict[int, dict[tuple[int, int], dict[str, dict[tuple[int, int], list[tuple[int, str]]]]]] = {}
        for i, t in enumerate(terms):
            k, n = allowed_edits(t), len(t)
            cuts = [n * j // (k + 1) for j in range(k + 2)]
            for length in range(n - k, n + k + 1) if k else ():
                at_ends = [(0, cuts[1], HEAD, t[: cuts[1]], t[cuts[1] :]), (length - n + cuts[k], length, TAIL, t[cuts[k] :], t[: cuts[k]][::-1])]
                inside = [(cuts[j] + move, cuts[j + 1] + move, MIDDLE, t[cuts[j] : cuts[j + 1]], t) for j in range(1, k) for move in range(1 - k, k)]
                for low, high, kind, part, rest in at_ends + inside:
                    parts = slices.setdefault(length, {}).setdefault((low, high), {})
                    parts.setdefault(part, {}).setdefault((k, kind), []).append((i, rest))
        self.slices = {
            length: [
                (low, high, {part: [(*key, [letters_of(terms[i]) for i, _ in own], [i for i, _ in own], trie([rest for _, rest in own])) for key, own in kinds.items()] for part, kinds in parts.items()})
                for (low, high), parts in here.items()
            ]
            for length, here in slices.items()
        }

    def _near(self, word: str) -> list[tuple[int, int]]:
        """(distance, term) of terms of more than four letters; a term may come up more than once, once at least with its distance."""
        near, letters = [], -1
        for low, high, parts in self.slices.get(len(word), ()):
            for k, kind, others, ids, root in parts.get(word[low:high], ()):
                letters = letters_of(word) if letters < 0 else letters
                if _may_be_near(letters, others, k):
                    rest = word[high:] if kind == HEAD else word[:low][::-1] if kind == TAIL else word
                    near += [(d, ids[j]) for j, d in matches(root, rest, k)]
        return near

    def __missing__(self, written: str) -> tuple[int, int] | None:
        best, word = None, written.lower()
        if word in self.exact:
            best = (self.exact[word], 0)
        elif word not in self.ignored:
            found = min(self._near(word), default=None)
            best = found and found[::-1]
        self[written] = best
        return best


def _mentioned(text: str, low: int, high: int, around: list[str]) -> bool:
    """Whether the hit text[low:high] is quoted or reported."""
    start = text.rfind("\n", 0, low) + 1
    line_end = text.find("\n", high)
    before, after = text[start:low], text[high : len(text) if line_end < 0 else line_end]
    if before.lstrip().startswith(">"):
        return True
    for opened, closed in QUOTES:
        if opened == closed:
            if before.count(opened) % 2 and closed in after:
                return True
        elif before.rfind(opened) > before.rfind(closed) and closed in after:
            return True
    return any(w.lower() in REPORT for w in around)


@dataclass
class Model:
    terms: list[str] = field(default_factory=list)
    weights: list[float] = field(default_factory=list)
    ignored: frozenset[str] = frozenset()
    bias: float = -2.0
    slopes: tuple[float, float, float] = (1.0, 0.5, 0.2)

    def lookup(self) -> _Lookup:
        return _Lookup(self.terms, self.ignored)

    def features(self, text: str | None, lookup: _Lookup) -> tuple[float, float, float]:
        """Log sums of evidence: terms as written, misspelled, mentioned."""
        if not text or not self.terms:
            return 0.0, 0.0, 0.0
        if len(lookup) > CACHED:
            lookup.clear()
        words = WORD.findall(text)
        found = [(i, hit) for i, hit in enumerate(map(lookup.__getitem__, words)) if hit]
        if not found:
            return 0.0, 0.0, 0.0
        spans = [m.span() for m in WORD.finditer(text)]
        sums = [0.0, 0.0, 0.0]
        for i, (term, distance) in found:
            near = words[max(0, i - WINDOW) : i] + words[i + 1 : i + 1 + WINDOW]
            told = _mentioned(text, *spans[i], near)
            sums[2 if told else 1 if distance else 0] += self.weights[term]
        return math.log1p(sums[0]), math.log1p(sums[1]), math.log1p(sums[2])

    def score(self, x: tuple[float, float, float]) -> float:
        z = self.bias + sum(a * b for a, b in zip(self.slopes, x, strict=True))
        return 1 / (1 + math.exp(-max(-500.0, min(500.0, z))))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _surroundings(rows: DataFrame, only: frozenset[str] | None) -> DataFrame:
    """word, n: in how many different surroundings the word occurs, each text's first occurrence counting."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = set()
            for text in batch.column(0).to_pylist():
                words, seen = [w.lower() for w in WORD.findall(text)], set()
                for i, w in enumerate(words):
                    if w not in seen and (only is None or w in only):
                        seen.add(w)
                        found.add((w, hash_of(words[max(0, i - 1) : i] + ["\x00"] + words[i + 1 : i + 2])))
            out = sorted(found)
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.string()), pa.array([x[1] for x in out], pa.int64())], names=["word", "around"])

    return rows.select("text").mapInArrow(run, "word string, around long").distinct().groupBy("word").agg(F.count(F.lit(1)).alias("n"))


def _evidence(sample: DataFrame, least: int) -> DataFrame:
    """word, t, c: different surroundings in toxic and in other texts, for all words with ``least`` of them in toxic ones; the sample bounds their number."""
    toxic = _surroundings(sample.where("toxic = 1"), None).where(F.col("n") >= least).collect()
    named = sample.sparkSession.createDataFrame([(r["word"], r["n"]) for r in toxic], "word string, t long")
    other = _surroundings(sample.where("toxic = 0"), frozenset(r["word"] for r in toxic))
    return named.join(other, "word", "left").select("word", "t", F.coalesce("n", F.lit(0)).alias("c"))


def hash_of(words: list[str]) -> int:
    import zlib

    joined = " ".join(words).encode()
    return zlib.crc32(joined) << 31 ^ zlib.adler32(joined)


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS, evidence: float = LEAST_EVIDENCE) -> Model:
    """Learns from at most ``sample_rows`` labelled rows, chosen by a hash of doc_id; only those, terms and sums reach the driver."""
    usable = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1) & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    chosen = usable.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    sample = cut(docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("text", "toxic").where("text is not null").distinct(), "toxic-sample")
    n1, n0 = sample.agg(F.coalesce(F.sum("toxic"), F.lit(0)), F.coalesce(F.sum(1 - F.col("toxic")), F.lit(0))).first()
    share = min(0.5, (n1 + 0.5) / (n1 + n0 + 1))
    if not n1 or not n0:
        return Model(bias=math.log(share / (1 - share)))
    t, c = F.col("t") + 0.5, F.col("c") + 0.5
    odds = F.log(t / F.greatest(n1 - F.col("t") + 0.5, F.lit(0.5))) - F.log(c / F.greatest(n0 - F.col("c") + 0.5, F.lit(0.5)))
    ranked = _evidence(sample, LEAST_SURROUNDINGS).withColumn("odds", odds).withColumn("z", odds / F.sqrt(1 / t + 1 / c)).where((F.col("z") >= evidence) & (F.col("odds") >= LEAST_ODDS))
    best = ranked.orderBy(F.desc("z"), "word").collect()  # all with enough evidence; the sample bounds them
    model = Model([r["word"] for r in best], [r["odds"] for r in best], bias=math.log(share / (1 - share)))
    model.ignored = frozenset(_misspelled_by_chance(sample, model))
    x, y = _training(sample, model)
    model.bias, model.slopes = _logistic(x, y, model.bias)
    return model


def _misspelled_by_chance(sample: DataFrame, model: Model) -> list[str]:
    """Words of non-toxic sample texts that are near a term, each once; at most what lies within the edits of the terms."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        look = model.lookup()
        for batch in batches:
            near = {w.lower() for text in batch.column(0).to_pylist() for w in set(WORD.findall(text)) if (hit := look[w]) and hit[1]}
            yield pa.RecordBatch.from_arrays([pa.array(sorted(near), pa.string())], names=["word"])

    return [r["word"] for r in sample.where("toxic = 0").select("text").mapInArrow(run, "word string").distinct().collect()]


def _training(sample: DataFrame, model: Model) -> tuple[np.ndarray, np.ndarray]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        look = model.lookup()
        for batch in batches:
            x = [model.features(text, look) for text in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([*[pa.array([r[i] for r in x], pa.float64()) for i in range(3)], batch.column(1)], names=["a", "b", "c", "toxic"])

    rows = np.array(sample.select("text", "toxic").mapInArrow(run, "a double, b double, c double, toxic int").collect(), float).reshape(-1, 4)
    rows = rows[np.lexsort(rows.T)]
    return rows[:, :3], rows[:, 3]


def _logistic(x: np.ndarray, y: np.ndarray, bias: float) -> tuple[float, tuple[float, float, float]]:
    """Newton steps with a weak prior. Evidence never counts against toxicity, and a kind that the sample hardly has leans on the first."""
    a = np.column_stack([np.ones(len(x)), x])
    w, prior, pull = np.array([bias, 1.0, 0.5, 0.1]), np.array([bias, 1.0, 0.5, 0.1]), np.array([0.01, 0.3, 1.0, 1.0])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip((a * w).sum(axis=1), -30, 30)))
        curve = np.array([[(a[:, i] * a[:, j] * p * (1 - p)).sum() for j in range(4)] for i in range(4)])
        step = np.linalg.solve(curve + np.diag(pull), (a * (y - p)[:, None]).sum(axis=0) - pull * (w - prior))
        w = w + np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    w[1:] = np.maximum(w[1:], 0.0)
    if not x[:, 1].any():
        w[2] = 0.7 * w[1]
    return float(w[0]), (float(w[1]), float(w[2]), float(w[3]))


def scored(docs: DataFrame, model: Model, name: str = "toxic_score") -> DataFrame:
    """docs with the score added as the column ``name``; rows stay where they are, nothing is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        look = model.lookup()
        for batch in batches:
            text = batch.column(batch.schema.get_field_index("text"))
            out = pa.array([model.score(model.features(x.as_py(), look)) for x in text], pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns, out], names=[*batch.schema.names, name])

    from pyspark.sql.types import DoubleType, StructField, StructType

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, DoubleType())]))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = scored(docs.select("doc_id", "text"), fit(docs, table(spark, sf_dir, "labels")))
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.col("toxic_score").alias("score"), (F.col("toxic_score") >= THRESHOLD).cast("int").alias("predicted"))
