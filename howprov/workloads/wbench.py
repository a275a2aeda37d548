"""Graph-pattern templates: linear (L), star (S), snowflake (F), complex (C), and linear ones with an optional part (O)."""

from __future__ import annotations

import random

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from howprov.functions.formula import var
from howprov.plans import algebra as A
from howprov.sources.kg import facts

T, v = A.Triple, A.v
c, e, n, o, s, p, l, r, d, b = (v(x) for x in ("c", "e", "n", "o", "s", "p", "l", "r", "d", "b"))  # noqa: E741

#: Default constants, and the predicate whose objects (or subjects) another instance draws from.
DEFAULTS = {
    "L1": ("n:7",), "L2": ("r:2",), "L3": ("BUILDING",), "L4": ("en",), "L5": ("NATION_12",), "S1": ("p:16",), "S2": ("n:7", "BUILDING"), "S3": ("PROMO",), "S4": ("en", "1"), "S5": ("F", "1-URGENT"), "S6": ("n:12",), "S7": ("p:16",),
    "F1": ("F", "BUILDING", "n:7"), "F2": ("R", "Brand#12"), "F3": ("NATION_12", "PROMO"), "F4": ("1-URGENT", "BUILDING", "Brand#12"), "F5": ("BUILDING",), "C1": (), "C2": (), "C3": (), "O1": ("n:7",), "O2": ("r:2",), "O3": ("BUILDING",), "O4": ("en",), "O5": ("BUILDING",),
}
DRAWN = {
    "L1": ("locatedIn",), "L2": ("inRegion",), "L3": ("segment",), "L4": ("lang",), "L5": ("nationName",), "S1": ("ofPart",), "S2": ("locatedIn", "segment"), "S3": ("partType",), "S4": ("lang", "quality"), "S5": ("status", "priority"), "S6": ("basedIn",), "S7": ("ofPart",),
    "F1": ("status", "segment", "locatedIn"), "F2": ("returnFlag", "brand"), "F3": ("nationName", "partType"), "F4": ("priority", "segment", "brand"), "F5": ("segment",), "C1": (), "C2": (), "C3": (), "O1": ("locatedIn",), "O2": ("inRegion",), "O3": ("segment",), "O4": ("lang",), "O5": ("segment",),
}
MONOTONE = [f"L{i}" for i in range(1, 6)] + [f"S{i}" for i in range(1, 8)] + [f"F{i}" for i in range(1, 6)] + ["C1", "C2", "C3"]
OPTIONAL = [f"O{i}" for i in range(1, 6)]


def wbench(name: str, constants: tuple[str, ...] | None = None) -> A.Query:
    """The template with its default or other constants."""
    k = DEFAULTS[name] if constants is None else constants
    match name:
        case "L1":
            return A.Select(("o",), A.BGP(T(o, "placedBy", c), T(c, "locatedIn", k[0])))
        case "L2":
            return A.Select(("c", "n"), A.BGP(T(c, "locatedIn", n), T(n, "inRegion", k[0])))
        case "L3":
            return A.Select(("c",), A.BGP(T(c, "did", e), T(c, "segment", k[0])))
        case "L4":
            return A.Select(("d", "s"), A.BGP(T(d, "lang", k[0]), T(d, "docSource", s)))
        case "L5":
            return A.Select(("p",), A.BGP(T(s, "basedIn", n), T(n, "nationName", k[0]), T(s, "supplies", p)))
        case "S1":
            x = [v(f"x{i}") for i in range(6)]
            return A.BGP(T(l, "ofPart", k[0]), T(l, "ofOrder", x[0]), T(l, "quantity", x[1]), T(l, "price", x[2]), T(l, "discount", x[3]), T(l, "returnFlag", x[4]), T(l, "shippedOn", x[5]))
        case "S2":
            return A.Select(("c", "b"), A.BGP(T(c, "locatedIn", k[0]), T(c, "segment", k[1]), T(c, "custBalance", b)))
        case "S3":
            return A.BGP(T(p, "partType", k[0]), T(p, "brand", b), T(p, "size", s), T(p, "partName", n))
        case "S4":
            return A.Select(("d", "s"), A.BGP(T(d, "lang", k[0]), T(d, "quality", k[1]), T(d, "docSource", s)))
        case "S5":
            return A.Select(("o", "d"), A.BGP(T(o, "status", k[0]), T(o, "priority", k[1]), T(o, "orderedOn", d)))
        case "S6":
            return A.Select(("s",), A.BGP(T(s, "basedIn", k[0]), T(s, "suppBalance", b), T(s, "supplies", p)))
        case "S7":
            return A.BGP(T(k[0], "brand", b), T(k[0], "partType", s), T(l, "ofPart", k[0]))
        case "F1":
            return A.Select(("o", "c"), A.BGP(T(o, "status", k[0]), T(o, "placedBy", c), T(c, "segment", k[1]), T(c, "locatedIn", k[2])))
        case "F2":
            return A.Select(("l", "p"), A.BGP(T(l, "returnFlag", k[0]), T(l, "quantity", e), T(l, "ofPart", p), T(p, "brand", k[1]), T(p, "size", s)))
        case "F3":
            return A.Select(("l",), A.BGP(T(l, "ofSupplier", s), T(s, "basedIn", n), T(n, "nationName", k[0]), T(l, "ofPart", p), T(p, "partType", k[1])))
        case "F4":
            return A.Select(("o",), A.BGP(T(l, "ofOrder", o), T(o, "priority", k[0]), T(o, "placedBy", c), T(c, "segment", k[1]), T(l, "ofPart", p), T(p, "brand", k[2])))
        case "F5":
            return A.Select(("c", "r"), A.BGP(T(c, "did", e), T(c, "segment", k[0]), T(c, "locatedIn", n), T(n, "inRegion", r)))
        case "C1":
            return A.Select(("n",), A.BGP(T(l, "ofSupplier", s), T(s, "basedIn", n), T(l, "ofOrder", o), T(o, "placedBy", c), T(c, "locatedIn", n)))
        case "C2":
            two = v("o2")
            return A.Select(("c",), A.Filter(A.BGP(T(o, "contains", p), T(two, "contains", p), T(o, "placedBy", c), T(two, "placedBy", c)), var("o").ne(var("o2"))))
        case "C3":
            return A.Select(("c",), A.BGP(T(c, "locatedIn", n), T(c, "segment", s), T(c, "custBalance", b), T(c, "did", e)))
        case "O1":
            return A.Select(("o",), A.Optional(T(o, "placedBy", c), T(c, "locatedIn", k[0])))
        case "O2":
            return A.Select(("c", "n"), A.Optional(T(c, "locatedIn", n), T(n, "inRegion", k[0])))
        case "O3":
            return A.Select(("c",), A.Optional(T(c, "did", e), T(c, "segment", k[0])))
        case "O4":
            return A.Select(("d", "b"), A.Optional(T(d, "lang", k[0]), T(d, "quality", b)))
        case "O5":
            return A.Select(("c",), A.Optional(T(c, "segment", k[0]), T(c, "did", e)))
    raise KeyError(name)


def predicates_of(q: A.Query) -> list[str]:
    return sorted({x.p for x in A.walk(q) if isinstance(x, A.Triple) and isinstance(x.p, str)})


def instances(spark: SparkSession, sf_dir: str, name: str, count: int = 10, seed: int = 0) -> list[A.Query]:
    """Instances with constants drawn from the values of the data, seeded; at most 10,000 values of a predicate are drawn from."""
    rnd, pools = random.Random(f"{name}:{seed}"), []
    for predicate in DRAWN[name]:
        values = facts(spark, sf_dir, predicate).select("o").distinct().orderBy(F.md5("o")).limit(10_000).collect()
        pools.append([x["o"] for x in values])
    return [wbench(name, tuple(rnd.choice(pool) for pool in pools)) for _ in range(count)]
