"""Row-at-a-time reference of refinement: its own structure, for small relations."""

from __future__ import annotations

from itertools import product
from math import log2, sqrt


def entropy(values):
    n, seen = len(values), {}
    for v in values:
        seen[v] = seen.get(v, 0) + 1
    return -sum(c / n * log2(c / n) for c in seen.values())


def chi(a, b, p):
    out = 0.0
    for seen, want in ((a, p * (a + b)), (b, (1 - p) * (a + b))):
        out += (seen - want) ** 2 / want if want else (float("inf") if seen else 0.0)
    return out


def refine(batches, combos, frequent, params):
    """``batches``: lists of row dicts in order.  Returns {(lhs, rhs): (state, rc, ri, rv, rows)}."""
    p = params
    attrs = {a for _, c in combos for a in c}
    everything = {}
    for target in sorted(attrs):
        for y in frequent.get(target, []):
            everything.update(_one(batches, combos, frequent, p, target, y))
    return everything


def _one(batches, combos, frequent, p, target, y):
    live, registered, out, number = [], set(), {}, 0
    for rank, combo in combos:
        if target in combo:
            rest = [a for a in combo if a != target]
            for values in product(*(frequent.get(a, []) for a in rest)):
                live.append(dict(lhs=dict(zip(rest, values)), moved=0, scores=[], c=0, i=0))
    rows = []
    for batch in batches:
        for row in batch:
            rows.append(row)
            for r in live:
                if all(row[a] == v for a, v in r["lhs"].items()):
                    if row[target] == y:
                        r["c"] += 1
                    else:
                        r["i"] += 1
        n, nxt, children = len(rows), [], []
        for r in live:
            rc, ri = r["c"], r["i"] - r["moved"]
            rv = n - rc - r["i"] + r["moved"]
            if rc + rv and rc / (rc + rv) < p.min_support and chi(rc, rv, p.min_support) > p.critical:
                if len(r["lhs"]) > 1:
                    ranked = []
                    for a, v in r["lhs"].items():
                        both = sum(x[a] == v and x[target] == y for x in rows)
                        joint = entropy([(x[a], x[target]) for x in rows])
                        ranked.append((-(1 - both / n) * joint, a))
                    for _, a in sorted(ranked)[: p.top_k]:
                        lhs = {k: v for k, v in r["lhs"].items() if k != a}
                        key = tuple(sorted(lhs.items()))
                        if key not in registered:
                            registered.add(key)
                            match = [x for x in rows if all(x[k] == v for k, v in lhs.items())]
                            c = sum(x[target] == y for x in match)
                            children.append(dict(lhs=lhs, moved=0, scores=list(r["scores"]), c=c, i=len(match) - c))
                continue
            if rc + ri and ri / (rc + ri) > p.max_inconsistency and chi(ri, rc, p.max_inconsistency) > p.critical:
                r["moved"] += ri
                ri, rv = 0, rv + ri
            if p.stability_threshold is not None:
                bits = sum(entropy([x[a] for x in rows]) for a in [*r["lhs"], target])
                r["scores"].append(rc / (rc + rv) * bits if rc + rv else 0.0)
                last = r["scores"][-p.stability_window :]
                mean = sum(last) / len(last)
                sd = sqrt(sum((s - mean) ** 2 for s in last) / len(last))
                if len(last) == p.stability_window and mean > 0 and sd / mean <= p.stability_threshold:
                    out[tuple(sorted(r["lhs"].items())), (target, y)] = ("STABLE", rc, ri, rv, n)
                    continue
            nxt.append(r)
        live = nxt + children
    for r in live:
        rc, ri = r["c"], r["i"] - r["moved"]
        out[tuple(sorted(r["lhs"].items())), (target, y)] = ("EXHAUSTED", rc, ri, len(rows) - rc - ri, len(rows))
    return out
