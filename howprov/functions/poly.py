"""Polynomials over sources.

As columns they are structs (kind, parts): kind a for a source, 0 or 1; p for a product of parts; s for a sum; m for a difference of
two parts; d for a mark around a sum. Parts are texts in canonical order, so equal expressions made of the same sources in the same shape print alike.
Text form: a*b, a + b, (a - b), delta(a + b). The kernels below read that text; they are pandas UDFs only because expressions have no fixed depth.
"""

from __future__ import annotations

import random
import re
from collections import Counter
from collections.abc import Callable, Iterator
from urllib.parse import quote, unquote

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

TYPE = "struct<kind:string,parts:array<string>>"


def _make(kind: Column | str, parts: Column) -> Column:
    return F.struct((F.lit(kind) if isinstance(kind, str) else kind).alias("kind"), parts.alias("parts"))


#: What a source's name must not have as it stands: it would read as an operator, or as 0 or 1.
_ODD = r"[%()*\s]|^[01]$|^$"


def name(source: Column) -> Column:
    """A source as polynomials spell it: names with odd signs are percent-encoded, all others stay."""
    s = source.cast("string")
    coded = F.regexp_replace(F.regexp_replace(F.url_encode(s), r"\+", "%20"), r"\*", "%2A")
    return F.when(s.rlike(_ODD), F.when(s.isin("0", "1"), F.concat(F.lit("%3"), s)).when(s == "", F.lit("%")).otherwise(coded)).otherwise(s)


def escaped(source: str) -> str:
    """The same for a Python text."""
    if not re.search(_ODD, source):
        return source
    return f"%3{source}" if source in ("0", "1") else quote(source, safe="").replace("~", "%7E") if source else "%"


def unescaped(name: str) -> str:
    """The source behind a name in a polynomial."""
    return "" if name == "%" else unquote(name) if "%" in name else name


def atom(source: Column) -> Column:
    return _make("a", F.array(name(source)))


def constant(value: str) -> Column:
    return _make("a", F.array(F.lit(value)))


ZERO, ONE = "0", "1"


def text(x: Column) -> Column:
    parts, kind = x["parts"], x["kind"]
    return F.when(kind == "p", F.array_join(parts, "*")).when(kind == "s", F.array_join(parts, " + ")).when(kind == "m", F.concat(F.lit("("), F.array_join(parts, " - "), F.lit(")"))).when(kind == "d", F.concat(F.lit("delta("), F.array_join(parts, " + "), F.lit(")"))).otherwise(F.get(parts, F.lit(0)))


def _wrapped(x: Column) -> Column:
    """As an operand of a product or difference: sums in brackets."""
    return F.when(x["kind"] == "s", F.concat(F.lit("("), text(x), F.lit(")"))).otherwise(text(x))


def _is(x: Column, value: str) -> Column:
    return (x["kind"] == "a") & (F.get(x["parts"], F.lit(0)) == value)


def times(x: Column, y: Column) -> Column:
    factors = lambda z: F.when(z["kind"] == "p", z["parts"]).when(_is(z, ONE), F.array().cast("array<string>")).otherwise(F.array(_wrapped(z)))
    a, b = F.get(x["parts"], F.lit(0)), F.get(y["parts"], F.lit(0))
    two = (x["kind"] == "a") & (y["kind"] == "a")  # by far the most common product: no sorting of an array
    product = F.when(two, F.array(F.least(a, b), F.greatest(a, b))).otherwise(F.array_sort(F.concat(factors(x), factors(y))))
    plain = F.when(_is(x, ONE), y).when(_is(y, ONE), x).otherwise(_make("p", product))
    return F.when(_is(x, ZERO) | _is(y, ZERO), constant(ZERO)).otherwise(plain)


def terms(x: Column) -> Column:
    return F.when(x["kind"] == "s", x["parts"]).when(_is(x, ZERO), F.array().cast("array<string>")).otherwise(F.array(text(x)))


def plus(x: Column, y: Column) -> Column:
    return F.when(_is(x, ZERO), y).when(_is(y, ZERO), x).otherwise(_make("s", F.array_sort(F.concat(terms(x), terms(y)))))


def sum_of(xs: Column) -> Column:
    """The sum of an array of polynomials."""
    some = F.filter(xs, lambda x: ~_is(x, ZERO))
    return F.when(F.size(some) == 0, constant(ZERO)).when(F.size(some) == 1, F.get(some, F.lit(0))).otherwise(_make("s", F.array_sort(F.flatten(F.transform(some, terms)))))


def plus_agg(x: Column) -> Column:
    """Sum over a group."""
    return sum_of(F.collect_list(x))


def minus(x: Column, y: Column) -> Column:
    difference = _make("m", F.array(_wrapped(x), _wrapped(y)))
    return F.when(_is(x, ZERO), constant(ZERO)).otherwise(difference)


def with_texts(x: Column) -> Column:
    """x with ``whole``, its text, and ``single``, its text where it is one factor of whatever product it enters, else null."""
    constants = _is(x, ZERO) | _is(x, ONE)
    return F.struct(x["kind"].alias("kind"), x["parts"].alias("parts"), text(x).alias("whole"), F.when((x["kind"] != "p") & ~constants, _wrapped(x)).alias("single"))


def product_text(x: Column, y: Column) -> Column:
    """The text of x times y, both ``with_texts``."""
    a, b = x["single"], y["single"]
    is_one = lambda z: z["single"].isNull() & (z["whole"] == ONE)
    is_zero = lambda z: z["single"].isNull() & (z["whole"] == ZERO)
    factors = lambda z: F.when(z["single"].isNull(), z["parts"]).otherwise(F.array(z["single"]))
    some = F.when(is_zero(x) | is_zero(y), F.lit(ZERO)).when(is_one(x), y["whole"]).when(is_one(y), x["whole"])
    return F.when(a.isNotNull() & b.isNotNull(), F.concat(F.least(a, b), F.lit("*"), F.greatest(a, b))).otherwise(some.otherwise(F.array_join(F.sort_array(F.concat(factors(x), factors(y))), "*")))


def operand_agg(x: Column) -> Column:
    """Sum over a group of polynomials ``with_texts``, as the text of an operand."""
    return _wrapped(plus_agg(_make(x["kind"], x["parts"])))


def difference_text(x: Column, y: Column) -> Column:
    """The text of x ``with_texts`` minus an operand's text."""
    return F.when(x["single"].isNull() & (x["whole"] == ZERO), F.lit(ZERO)).otherwise(F.concat(F.lit("("), F.coalesce(x["single"], x["whole"]), F.lit(" - "), y, F.lit(")")))


def delta(x: Column) -> Column:
    return _make("d", F.when(_is(x, ZERO), F.array(F.lit(ZERO))).otherwise(terms(x)))


# --- kernels over text ---------------------------------------------------------------------------------------------------------------

Tree = tuple  # ("a", source) | ("+", [trees]) | ("*", [trees]) | ("-", left, right) | ("d", tree)
_TOKEN = re.compile(r"delta\(|[()*]| \+ | - |[^()*\s]+")


def parse(s: str) -> Tree:
    """The tree of a polynomial's text."""
    tokens = _TOKEN.findall(s)
    pos = 0

    def peek() -> str | None:
        return tokens[pos] if pos < len(tokens) else None

    def total() -> Tree:
        nonlocal pos
        out = [difference()]
        while peek() == " + ":
            pos += 1
            out.append(difference())
        return out[0] if len(out) == 1 else ("+", out)

    def difference() -> Tree:
        nonlocal pos
        out = product()
        while peek() == " - ":
            pos += 1
            out = ("-", out, product())
        return out

    def product() -> Tree:
        nonlocal pos
        out = [single()]
        while peek() == "*":
            pos += 1
            out.append(single())
        return out[0] if len(out) == 1 else ("*", out)

    def single() -> Tree:
        nonlocal pos
        t = tokens[pos]
        pos += 1
        if t in ("(", "delta("):
            inner = total()
            pos += 1
            return ("d", inner) if t == "delta(" else inner
        return ("a", t)

    return total()


def show(t: Tree) -> str:
    """Canonical text."""
    kind = t[0]
    if kind == "a":
        return t[1]
    if kind == "d":
        return f"delta({show(t[1])})"
    if kind == "-":
        return f"({_operand(t[1])} - {_operand(t[2])})"
    flat: list[str] = []
    for x in t[1]:
        flat += [show(y) for y in x[1]] if x[0] == kind == "+" else [_operand(y) for y in x[1]] if x[0] == kind else [_operand(x) if kind == "*" else show(x)]
    return (" + " if kind == "+" else "*").join(sorted(flat))


def _operand(t: Tree) -> str:
    return f"({show(t)})" if t[0] == "+" else show(t)


def evaluate(t: Tree, value: Callable[[str], object], k) -> object:
    """The tree in a semiring given as Python functions (zero, one, plus, times, minus)."""
    kind = t[0]
    if kind == "a":
        return k.zero if t[1] == ZERO else k.one if t[1] == ONE else value(unescaped(t[1]))
    if kind == "d":
        return k.delta(evaluate(t[1], value, k))
    if kind == "-":
        return k.minus(evaluate(t[1], value, k), evaluate(t[2], value, k))
    parts = [evaluate(x, value, k) for x in t[1]]
    out = parts[0]
    for p in parts[1:]:
        out = k.plus(out, p) if kind == "+" else k.times(out, p)
    return out


def simplify(t: Tree) -> Tree:
    """0 and 1 rules, x - 0 = x, x - x = 0."""
    kind = t[0]
    if kind == "a":
        return t
    if kind == "d":
        inner = simplify(t[1])
        return ("a", ZERO) if inner == ("a", ZERO) else ("d", inner)
    if kind == "-":
        x, y = simplify(t[1]), simplify(t[2])
        if y == ("a", ZERO) or x == ("a", ZERO):
            return x
        return ("a", ZERO) if show(x) == show(y) else ("-", x, y)
    parts = [simplify(x) for x in t[1]]
    if kind == "*":
        if ("a", ZERO) in parts:
            return ("a", ZERO)
        parts = [p for p in parts if p != ("a", ONE)]
        empty = ONE
    else:
        parts = [p for p in parts if p != ("a", ZERO)]
        empty = ZERO
    return ("a", empty) if not parts else parts[0] if len(parts) == 1 else (kind, parts)


def negation_normal(t: Tree) -> Counter:
    """Monomials (sources, excluded sub-polynomials) with coefficients: x - y is x times (1 - y), and 1 - (y + z) is (1 - y)(1 - z)."""
    kind = t[0]
    if kind == "a":
        return Counter() if t[1] == ZERO else Counter({((t[1],) if t[1] != ONE else (), ()): 1})
    if kind == "d":
        return Counter({((show(t),), ()): 1})
    if kind == "-":
        right = simplify(t[2])
        gone = [] if right == ("a", ZERO) else sorted(show(x) for x in (right[1] if right[0] == "+" else [right]))
        return Counter({(p, tuple(sorted({*n, *gone}))): c for (p, n), c in negation_normal(t[1]).items()})
    if kind == "+":
        out: Counter = Counter()
        for x in t[1]:
            out.update(negation_normal(x))
        return out
    acc = Counter({((), ()): 1})
    for x in t[1]:
        new: Counter = Counter()
        for (p, n), c in acc.items():
            for (q, m), d in negation_normal(x).items():
                new[tuple(sorted(p + q)), tuple(sorted({*n, *m}))] += c * d
        acc = new
    return acc


def monomials(t: Tree) -> list[str]:
    """Monomials as often as their coefficients say; excluded sub-polynomials follow as (1 - y)."""
    out = []
    for (p, n), c in negation_normal(t).items():
        mono = "*".join(sorted([*p, *(f"(1 - {_operand(parse(x))})" for x in n)])) or ONE
        out += [mono] * c
    return out


def expand(t: Tree) -> str:
    """Sum of monomials; coefficients are spelled out, excluded sub-polynomials follow as (1 - y)."""
    return " + ".join(sorted(monomials(t))) or ZERO


def factor(t: Tree) -> str:
    """Sources common to all terms taken out of a sum, again and again; the fewest-term rest first."""
    monos = negation_normal(t)
    if any(n for _, n in monos) or not monos:
        return show(t)

    def take(rows: list[tuple[str, ...]]) -> str:
        if len(rows) == 1:
            return "*".join(rows[0]) or ONE
        counts = Counter(x for r in rows for x in set(r))
        best, n = min(counts.items(), key=lambda kv: (-kv[1], kv[0])) if counts else ("", 0)
        if n < 2:
            return " + ".join(sorted("*".join(r) or ONE for r in rows))
        have, rest = [], []
        for r in rows:
            if best in r:
                i = r.index(best)
                have.append(r[:i] + r[i + 1 :])
            else:
                rest.append(r)
        inner = take(have)
        head = f"{best}*({inner})" if " + " in inner else f"{best}*{inner}" if inner != ONE else best
        return " + ".join(sorted([head, *([take(rest)] if rest else [])]))

    return take([p for (p, _), c in monos.items() for _ in range(c)])


def sources(t: Tree) -> list[str]:
    if t[0] == "a":
        return [] if t[1] in (ZERO, ONE) else [unescaped(t[1])]
    return sorted({s for x in (t[1] if t[0] in "+*" else t[1:]) for s in sources(x)})


def leaves(t: Tree) -> Iterator[str]:
    """Sources as often as they are named."""
    if t[0] == "a":
        if t[1] not in (ZERO, ONE):
            yield unescaped(t[1])
    else:
        for x in t[1] if t[0] in "+*" else t[1:]:
            yield from leaves(x)


def positive_monomials(t: Tree) -> list[list[str]]:
    return [list(x) for x in sorted({tuple(sorted({unescaped(s) for s in p})) for p, _ in negation_normal(t)})]


def probability(t: Tree, chance: Callable[[str], float], draws: int = 20_000, seed: int = 11) -> float:
    """The probability that the answer holds when sources hold independently.

    Exact where every source occurs once (sums, products and differences of independent parts), or where at most 16 sources occur, by all
    their worlds; else the share of ``draws`` random worlds.
    """
    from .semiring import PYTHON

    names, named = sources(t), list(leaves(t))
    if len(named) > len(names):  # sources that all terms share may be taken out
        other = parse(factor(t))
        t, named = (other, list(leaves(other))) if len(list(leaves(other))) == len(names) else (t, named)
    if len(named) == len(names):

        def independent(x: Tree) -> float:
            if x[0] == "a":
                return 0.0 if x[1] == ZERO else 1.0 if x[1] == ONE else chance(unescaped(x[1]))
            if x[0] == "d":
                return independent(x[1])
            if x[0] == "-":
                return independent(x[1]) * (1 - independent(x[2]))
            out = 1.0
            for y in x[1]:
                p = independent(y)
                out *= p if x[0] == "*" else 1 - p
            return out if x[0] == "*" else 1 - out

        return independent(t)
    k = PYTHON["boolean"]
    if len(names) <= 16:
        total = 0.0
        for world in range(1 << len(names)):
            held = {n: bool(world >> i & 1) for i, n in enumerate(names)}
            if evaluate(t, held.get, k):
                p = 1.0
                for n, h in held.items():
                    p *= chance(n) if h else 1 - chance(n)
                total += p
        return total
    rnd = random.Random(seed)
    return sum(bool(evaluate(t, {n: rnd.random() < chance(n) for n in names}.get, k)) for _ in range(draws)) / draws


def equivalent(a: str, b: str, draws: int = 64, seed: int = 3) -> bool:
    """Equal normal forms, or else equal values under ``draws`` random Boolean and bag valuations (which can only refute)."""
    from .semiring import PYTHON

    x, y = parse(a), parse(b)
    if negation_normal(x) == negation_normal(y):
        return True
    names, rnd = sorted({*sources(x), *sources(y)}), random.Random(seed)
    for _ in range(draws):
        bag = {n: rnd.randint(0, 3) for n in names}
        truth = {n: rnd.random() < 0.5 for n in names}
        if evaluate(x, bag.get, PYTHON["bag"]) != evaluate(y, bag.get, PYTHON["bag"]) or evaluate(x, truth.get, PYTHON["boolean"]) != evaluate(y, truth.get, PYTHON["boolean"]):
            return False
    return True


def kernel(f: Callable[[Tree], object], kind: str) -> Callable[[Column], Column]:
    """A column function over polynomial texts, in Arrow batches."""

    @F.pandas_udf(kind)
    def run(s: pd.Series) -> pd.Series:
        return s.map(lambda x: None if x is None else f(parse(x)))

    return run


def simplified(c: Column) -> Column:
    return kernel(lambda t: show(simplify(t)), "string")(c)


def expanded_sum(df: DataFrame, keys: list[str], x: str, nested: bool = True) -> DataFrame:
    """keys and ``poly``: the expanded sum of the polynomials (structs) in column x. Each is expanded on its own, so that no kernel ever holds an answer's whole sum; those without brackets are sums of products as they stand, and no kernel runs where the caller knows that all are (``nested`` false)."""
    whole = df.select(*keys, text(F.col(x)).alias("_t"))
    plain = ~F.col("_t").contains("(") & (F.col("_t") != ZERO)
    inner = kernel(monomials, "array<string>")(F.when(~plain, F.col("_t"))) if nested else F.array().cast("array<string>")
    each = whole.withColumn("_n", inner).select(*keys, F.explode_outer(F.when(plain, F.split("_t", r" \+ ")).otherwise(F.col("_n"))).alias("_m"))
    grouped = each.groupBy(*keys) if keys else each
    return grouped.agg(F.collect_list("_m").alias("_m")).select(*keys, F.when(F.size("_m") == 0, F.lit(ZERO)).otherwise(F.array_join(F.array_sort("_m"), " + ")).alias("poly"))


def expanded(c: Column) -> Column:
    return kernel(expand, "string")(c)


def factored(c: Column) -> Column:
    return kernel(factor, "string")(c)


def lineage(c: Column) -> Column:
    """The sources of a text, sorted; native."""
    names = F.filter(F.regexp_extract_all(F.regexp_replace(c, r"delta\(", "("), F.lit(r"([^()*\s]+)"), 1), lambda x: ~x.isin(ZERO, ONE, "+", "-"))
    return F.array_sort(F.array_distinct(F.transform(names, lambda x: F.when(x == "%", F.lit("")).when(F.contains(x, F.lit("%")), F.url_decode(x)).otherwise(x))))


def why(c: Column) -> Column:
    return kernel(positive_monomials, "array<array<string>>")(c)


def size_of(c: Column) -> Column:
    """How many sources a text names, with repetition."""
    return F.size(F.filter(F.regexp_extract_all(F.regexp_replace(c, r"delta\(", "("), F.lit(r"([^()*\s]+)"), 1), lambda x: ~x.isin(ZERO, ONE, "+", "-"))).cast("long")


def entries(t: Tree) -> Iterator[dict]:
    """Rows of a polynomial's normal form, see ``long_form``."""
    for i, ((held, gone), c) in enumerate(sorted(negation_normal(t).items())):
        row = {"monomial": i, "coefficient": c, "source": None, "exponent": 1, "excluded": False, "term": None, "nested": None}
        for s, e in sorted(Counter(held).items()):
            yield row | ({"nested": s} if s.startswith("delta(") else {"source": unescaped(s)}) | {"exponent": e}
        if not held:  # the constant 1
            yield row | {"source": ONE, "exponent": 0}
        for k, part in enumerate(gone):
            x = parse(part)
            factors = x[1] if x[0] == "*" else [x]
            if all(f[0] == "a" for f in factors):
                for s, e in sorted(Counter(f[1] for f in factors).items()):
                    yield row | {"source": unescaped(s), "exponent": e, "excluded": True, "term": k}
            else:
                yield row | {"excluded": True, "term": k, "nested": part}


def long_form(df: DataFrame, column: str, keys: list[str]) -> DataFrame:
    """keys, monomial (number in the text's normal form), coefficient, source, exponent, excluded (boolean), term, nested: the stored form at scale.

    ``term`` numbers the products that a monomial excludes; ``nested`` is the text of a part that isn't a product of sources, which then has no source.
    """
    kind = T.ArrayType(T.StructType.fromDDL("monomial int, coefficient int, source string, exponent int, excluded boolean, term int, nested string"))
    return df.select(*keys, F.explode(kernel(lambda t: list(entries(t)), kind)(F.col(column))).alias("m")).select(*keys, "m.*")
