"""A naive fixpoint of the ten rules over Python sets: shares nothing with the engine's order."""

VOCABULARY = {"type", "sc", "sp", "domain", "range"}


def fixpoint(triples: set[tuple[str, str, str]]) -> set[tuple[str, str, str]]:
    now = set(triples)
    while True:
        new = set()
        by = {p: [(s, o) for s, q, o in now if q == p] for p in VOCABULARY}
        for s, p, o in now:
            if p not in VOCABULARY:
                new |= {(s, "type", c) for q, c in by["domain"] if q == p}
                new |= {(o, "type", c) for q, c in by["range"] if q == p}
                new |= {(s, b, o) for a, b in by["sp"] if a == p}
        for p in ("sp", "sc"):
            new |= {(a, p, d) for a, b in by[p] for c, d in by[p] if b == c}
        new |= {(x, "type", d) for x, c in by["type"] for a, d in by["sc"] if a == c}
        for p in ("domain", "range"):
            new |= {(q, p, d) for q, c in by[p] for a, d in by["sc"] if a == c}
            new |= {(a, p, c) for q, c in by[p] for a, b in by["sp"] if b == q}
        if new <= now:
            return now
        now |= new


def reach(edges) -> set[tuple[str, str]]:
    after: dict[str, set[str]] = {}
    for a, b in edges:
        after.setdefault(a, set()).add(b)
    out = set()
    for start in after:
        todo, seen = list(after[start]), set()
        while todo:
            k = todo.pop()
            if k not in seen:
                seen.add(k)
                todo += after.get(k, ())
        out |= {(start, k) for k in seen}
    return out
