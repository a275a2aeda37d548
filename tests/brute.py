"""Queries over tiny graphs by brute force: dicts from mappings (frozensets of bindings) to values."""

from howprov.plans import algebra as A


def compatible(a, b):
    x, y = dict(a), dict(b)
    return all(y.get(k, v) == v for k, v in x.items())


def truth(e, m):
    """True, False or None (error)."""
    d = dict(m)
    match e.op:
        case "var":
            return d.get(e.args[0])
        case "const":
            return e.args[0]
        case "bound":
            return e.args[0].args[0] in d
        case "=" | "!=":
            a, b = (truth(x, m) for x in e.args)
            return None if a is None or b is None else (a == b) is (e.op == "=")
        case "not":
            a = truth(e.args[0], m)
            return None if a is None else not a
        case "and" | "or":
            vals = [truth(x, m) for x in e.args]
            decisive = e.op == "or"
            return decisive if decisive in vals else None if None in vals else not decisive
    raise ValueError(e.op)


def brute(q, graph, k):
    """graph: list of (s, p, o, value); k: zero, one, plus, times, minus."""
    run = lambda x: brute(x, graph, k)

    def added(pairs):
        out = {}
        for m, v in pairs:
            out[m] = k.plus(out[m], v) if m in out else v
        return out

    match q:
        case A.Empty():
            return {frozenset(): k.one}
        case A.Triple():
            pairs = []
            for s, p, o, value in graph:
                m, good = {}, True
                for term, x in ((q.s, s), (q.p, p), (q.o, o)):
                    if isinstance(term, A.Var):
                        good &= m.setdefault(term.name, x) == x
                    else:
                        good &= term == x
                if good:
                    pairs.append((frozenset(m.items()), value))
            return added(pairs)
        case A.And():
            a, b = run(q.left), run(q.right)
            return added((m | n, k.times(v, w)) for m, v in a.items() for n, w in b.items() if compatible(m, n))
        case A.Union():
            return added([*run(q.left).items(), *run(q.right).items()])
        case A.Diff() | A.Optional():
            a, b = run(q.left), run(q.right)
            overlap = getattr(q, "overlap", False)

            def meets(m, n):
                shared = dict(m).keys() & dict(n).keys()
                return compatible(m, n) and (not overlap or bool(shared)) and (q.cond is None or truth(q.cond, m | n) is True)

            rest = {}
            for m, v in a.items():
                total = k.zero
                for n, w in b.items():
                    if meets(m, n):
                        total = k.plus(total, w)
                rest[m] = k.minus(v, total)
            if isinstance(q, A.Diff):
                return rest
            return added([*((m | n, k.times(v, w)) for m, v in a.items() for n, w in b.items() if meets(m, n)), *rest.items()])
        case A.Filter():
            return {m: v for m, v in run(q.of).items() if truth(q.cond, m) is True}
        case A.Select():
            return added((frozenset((n, x) for n, x in m if n in q.names), v) for m, v in run(q.of).items())
    raise TypeError(q)
