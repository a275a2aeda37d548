"""Star, union and minus queries over the content views, drawn with a seed.

A minus query takes from a star the same star with its hidden variables renamed: it has no actual answers, and as many in the support as the star has.
"""

from __future__ import annotations

import random

from howprov.plans import algebra as A

#: Stars that the views can answer: the predicates of one kind of subject.
STARS = (("lang", "docSource", "quality"), ("lang", "docSource", "toxic"), ("lang", "quality", "toxic"), ("docSource", "quality"), ("locatedIn", "segment", "did"), ("segment", "did"), ("locatedIn", "did"), ("lang", "docSource"))


def star_query(seed: int) -> A.Query:
    """A star of two or more predicates; the subject and one object are selected."""
    rnd = random.Random(f"star:{seed}")
    predicates = list(STARS[seed % len(STARS)])
    rnd.shuffle(predicates)
    predicates = predicates[: rnd.randint(2, len(predicates))]
    shown = 0 if "did" not in predicates else next(i for i, p in enumerate(predicates) if p != "did")
    return A.Select(("x", f"y{shown}"), A.BGP(*[A.Triple(A.v("x"), p, A.v(f"y{i}")) for i, p in enumerate(predicates)]))


def renamed(q: A.Select) -> A.Select:
    """q with its hidden variables renamed."""
    return A.Select(q.names, A.rename_vars(q.of, {n: f"{n}_r" for n in A.in_scope(q.of) - set(q.names)}))


def union_query(seed: int) -> A.Query:
    q = star_query(seed)
    return A.Select(q.names, A.Union(q, renamed(q)))


def minus_query(seed: int) -> A.Query:
    q = star_query(seed)
    return A.Minus(q, renamed(q))


def realkg(kind: str, seed: int) -> A.Query:
    return {"star": star_query, "union": union_query, "minus": minus_query}[kind](seed)
