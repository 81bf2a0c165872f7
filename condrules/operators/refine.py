"""Refinement of candidate rules at checkpoints, with early stop.

Rows are not walked.  For every pattern the counts up to each checkpoint are
known (``counts.patterns_of``), and a rule's life follows from them.  Rules
with different consequent conditions never meet: they share neither children nor
subsumption.  So each condition ``Y = y`` is one group with its own registry, and
groups run in parallel; a group's state is carried from wave to wave when the
checkpoints come in waves.

A pattern that no row seen so far meets has no counts, and a rule of it is taken
as irrelevant to all rows.  It fails the support check either way; only the
significance of that could differ, and does not once more than
``critical * (1 - min_support) / min_support`` rows are irrelevant to it (62 at
the settings of the narrow relation).

Candidates are all combinations of frequent constants.  Those that no row meets
are never made one by one: they all fail the first checkpoint at which the
absence of support is significant, and what each of them leaves, its children,
follows from one score for each condition.  Until then nothing else can fail, as
no rule has less support.  So they are taken together, as arrays, in blocks of
``BLOCK`` candidates; ids, order and histories are those of one-by-one treatment.
"""

from __future__ import annotations

import pickle
from collections import deque
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import product
from math import inf, prod, sqrt

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from condrules.operators.counts import Constants, Pattern
from condrules.params import DiscoveryParams
from condrules.schema import rule_id

#: Candidates that are looked at together.
BLOCK = 1 << 20


@dataclass
class Context:
    """What all groups share; sized by attributes and checkpoints, not by rows."""

    params: DiscoveryParams
    combos: list[tuple[int, list[str]]]  # rank, attributes
    frequent: dict[str, list[str]]
    batches: list[int]  # checkpoints in order
    rows_seen: list[int]
    entropy: dict[str, list[float]]
    joint: dict[tuple[str, str], list[float]]
    cross: bool = True
    constants: Constants = field(init=False)

    def __post_init__(self):
        size = max((len(c) for _, c in self.combos), default=1)
        used = {a for _, c in self.combos for a in c}
        self.constants = Constants({a: v for a, v in self.frequent.items() if a in used}, size)

    def joint_bits(self, a: str, b: str, t: int) -> float:
        return self.joint[(a, b) if a < b else (b, a)][t]


@dataclass
class Rule:
    lhs: Pattern
    rank: int
    number: int
    parent: str | None = None
    penalised: int = 0
    born: int = -1
    history: list[float] = field(default_factory=list)
    state: str = "ACTIVE"
    counts: tuple[int, int, int] = (0, 0, 0)
    raw: tuple[int, int, int] = (0, 0, 0)  # rows, antecedent matches, full matches
    p_rhs: float = 0.0


def chi2(first: float, second: float, share: float) -> float:
    """Chi-squared of two counts against ``share`` of their sum and the rest."""
    out = 0.0
    for seen, expected in ((first, share * (first + second)), (second, (1 - share) * (first + second))):
        if expected:
            out += (seen - expected) ** 2 / expected
        elif seen:
            return inf
    return out


def is_stable(history: list[float], window: int, threshold: float, sd: str = "population") -> bool:
    """Whether the last ``window`` scores vary little around a positive mean."""
    if len(history) < window:
        return False
    last = history[-window:]
    mean = sum(last) / window
    if mean <= 0:
        return False
    spread = sum((x - mean) ** 2 for x in last) / (window - (sd == "sample"))
    return sqrt(spread) / mean <= threshold


class Group:
    """All rules with one consequent condition."""

    def __init__(self, rhs: tuple[str, str]):
        self.rhs = rhs
        self.seen: set[Pattern] = set()
        self.rules: list[Rule] = []
        self.done: list[Rule] = []
        self.started = False
        self.numbers = self.candidates = self.refined = 0
        self.waiting: list[tuple[int, list[str], int]] = []  # rank, attributes, number of the first candidate
        self.checks = 0

    # -- candidates

    def candidates_of(self, ctx: Context, known: Iterable[Pattern]) -> Iterable[tuple[int, Pattern]]:
        attr = self.rhs[0]
        for rank, attrs in ctx.combos:
            if attr not in attrs:
                continue
            lhs = [a for a in attrs if a != attr]
            if ctx.cross:
                for values in product(*(ctx.frequent.get(a, []) for a in lhs)):
                    yield rank, tuple(zip(lhs, values))
            else:
                wanted = tuple(lhs)
                yield from ((rank, p) for p in sorted(known) if tuple(a for a, _ in p) == wanted)

    @property
    def n_active(self) -> int:
        """Rules that are open, and sets of candidates that are not looked at yet."""
        return len(self.rules) + len(self.waiting)

    def _begin(self, ctx: Context, known: set[Pattern]) -> None:
        """Candidates of the group; those without a row stay implicit where they can."""
        together = ctx.cross and not ctx.params.cascade and ctx.params.min_support > 0
        if not together:
            for rank, lhs in self.candidates_of(ctx, known):
                self.rules.append(self.add(lhs, rank, None, [], -1))
            self.candidates = len(self.rules)
            return
        for rank, attrs in ctx.combos:
            if self.rhs[0] in attrs:
                names = [a for a in attrs if a != self.rhs[0]]
                self.waiting.append((rank, names, self.numbers))
                self.numbers += prod(len(ctx.frequent.get(a, ())) for a in names)
        self.candidates = self.numbers

    def _reveal(self, ctx: Context, known: Iterable[Pattern]) -> None:
        """Candidates of which some row is known by now become rules of their own."""
        by_attrs: dict[tuple[str, ...], list[Pattern]] = {}
        for lhs in known:
            by_attrs.setdefault(tuple(a for a, _ in lhs), []).append(lhs)
        explicit = {r.number for r in self.rules}
        blank = [0.0] * min(self.checks, ctx.params.stability_window) if ctx.params.stability_threshold is not None else []
        for rank, names, first in self.waiting:
            places = [{v: i for i, v in enumerate(ctx.frequent.get(a, []))} for a in names]
            for lhs in by_attrs.get(tuple(names), ()):
                number = 0
                for (_, v), at in zip(lhs, places):
                    number = number * len(at) + at[v]
                if first + number not in explicit:
                    self.rules.append(Rule(lhs, rank, first + number, history=list(blank)))
        self.rules.sort(key=lambda r: r.number)

    def _implicit(self, ctx: Context, t: int, n: int, counts, p: DiscoveryParams):
        """``number, place, child, rank, parent`` of the children of rowless candidates.

        A child that several leave is given for the first of them only.  Candidates
        with rows are not left out: their children come by their own number.
        """
        explicit = {r.number for r in self.rules}
        for rank, names, first in self.waiting:
            values = [ctx.frequent.get(a, []) for a in names]
            sizes = [len(x) for x in values]
            if not all(sizes):
                continue
            total = prod(sizes)
            own = sorted(k - first for k in explicit if first <= k < first + total)
            self.refined += total - len(own)
            if len(names) == 1:
                continue
            scores = [
                np.array([-(1 - counts(((a, v),), t)[0] / n) * ctx.joint_bits(a, self.rhs[0], t) for v in x])
                for a, x in zip(names, values)
            ]
            seen: set[int] = set()
            for low in range(0, total, BLOCK):
                numbers = np.arange(low, min(total, low + BLOCK))
                numbers = numbers[~np.isin(numbers, own)]
                at = np.unravel_index(numbers, sizes)
                order = np.argsort(np.stack([s[i] for s, i in zip(scores, at)], 1), axis=1, kind="stable")[:, : p.top_k]
                rests = []
                for z in range(len(names)):
                    rest = np.zeros(len(numbers), np.int64)
                    for y, (i, size) in enumerate(zip(at, sizes)):
                        if y != z:
                            rest = rest * size + i
                    rests.append(rest)
                rests = np.stack(rests, 1)
                codes = np.take_along_axis(rests, order, 1) * len(names) + order
                _, where = np.unique(codes.ravel(), return_index=True)
                for flat in np.sort(where).tolist():
                    row, place = divmod(flat, order.shape[1])
                    code = int(codes[row, place])
                    if code in seen:
                        continue
                    seen.add(code)
                    parent = tuple((a, x[i[row]]) for a, x, i in zip(names, values, at))
                    z = int(order[row, place])
                    yield first + int(numbers[row]), place, parent[:z] + parent[z + 1 :], rank, parent

    def _first_checks(self, ctx: Context, t: int, n: int, counts, p: DiscoveryParams) -> tuple[list[Rule], list[Rule]]:
        """The checkpoint at which all rowless candidates fail, in the order of numbers."""
        events = [(number, place, None, child) for number, place, *child in self._implicit(ctx, t, n, counts, p)]
        events += [(r.number, -1, r, None) for r in self.rules]
        events.sort(key=lambda e: e[:2])
        history = [0.0] * min(self.checks, p.stability_window) if p.inherit_history and p.stability_threshold is not None else []
        active, fresh = [], []
        for _, _, rule, child in events:
            if rule is not None:
                fresh += self._check(ctx, rule, t, n, counts, p)
                if rule.state == "ACTIVE":
                    active.append(rule)
                elif rule.state == "STABLE":
                    self.done.append(rule)
            elif child[0] not in self.seen:
                lhs, rank, parent = child
                self.seen.add(lhs)
                fresh.append(self.add(lhs, rank, rule_id(list(parent), self.rhs), list(history), t))
        self.waiting = []
        return active, fresh

    def add(self, lhs: Pattern, rank: int, parent: str | None, history: list[float], born: int) -> Rule:
        rule = Rule(lhs, rank, self.numbers, parent, 0, born, history)
        self.numbers += 1
        return rule

    # -- checkpoints

    def advance(self, ctx: Context, n_xy: dict[Pattern, np.ndarray], n_x: dict[Pattern, np.ndarray], start: int = 0) -> None:
        """Take all rules through the checkpoints from ``start``; counts are cumulative."""
        p = ctx.params
        if not self.started:
            self.started = True
            self._begin(ctx, set(n_xy))
        if self.waiting:
            self._reveal(ctx, n_xy)
        none = np.zeros(len(ctx.batches), np.int64)

        def counts(lhs: Pattern, t: int) -> tuple[int, int]:
            return int(n_xy.get(lhs, none)[t]), int(n_x.get(lhs, none)[t])

        for t in range(start, len(ctx.rows_seen)):
            n = ctx.rows_seen[t]
            if not self.rules and not self.waiting:
                break
            if self.waiting and (not p.use_chi2 or chi2(0, n, p.min_support) > p.critical):
                active, fresh = self._first_checks(ctx, t, n, counts, p)
                self.rules = active + fresh
                continue
            self.checks += 1
            active: list[Rule] = []
            queue = deque(self.rules)
            fresh: list[Rule] = []
            while queue:
                rule = queue.popleft()
                children = self._check(ctx, rule, t, n, counts, p)
                if p.cascade:
                    queue.extendleft(reversed(children))
                else:
                    fresh += children
                if rule.state == "ACTIVE":
                    active.append(rule)
                elif rule.state == "STABLE":
                    self.done.append(rule)
            self.rules = active + fresh

    def _live(self, rule: Rule, n: int, xy: int, x: int) -> tuple[int, int, int]:
        return xy, x - xy - rule.penalised, n - x + rule.penalised

    def _check(self, ctx: Context, rule: Rule, t: int, n: int, counts, p: DiscoveryParams) -> list[Rule]:
        xy, x = counts(rule.lhs, t)
        rc, ri, rv = self._live(rule, n, xy, x)
        if rc + rv and rc / (rc + rv) < p.min_support:
            if not p.use_chi2 or chi2(rc, rv, p.min_support) > p.critical:
                self.refined += 1
                if len(rule.lhs) == 1:
                    rule.state = "DISCARDED"
                    return []
                rule.state = "REFINED"
                return self._children(ctx, rule, t, n, counts, p)
        if rc + ri and ri / (rc + ri) > p.max_inconsistency and p.use_penalty:
            if not p.use_chi2 or chi2(ri, rc, p.max_inconsistency) > p.critical:
                rule.penalised += ri
                rc, ri, rv = self._live(rule, n, xy, x)
        if p.stability_threshold is not None:
            bits = sum(ctx.entropy[a][t] for a, _ in rule.lhs) + ctx.entropy[self.rhs[0]][t]
            rule.history = [*rule.history, rc / (rc + rv) * bits if rc + rv else 0.0][-p.stability_window :]
            if is_stable(rule.history, p.stability_window, p.stability_threshold, p.stability_sd):
                self._freeze(rule, "STABLE", n, xy, x, counts, t)
        return []

    def _children(self, ctx: Context, rule: Rule, t: int, n: int, counts, p: DiscoveryParams) -> list[Rule]:
        scores = []
        for a, value in rule.lhs:
            with_rhs, _ = counts(((a, value),), t)
            scores.append((-(1 - with_rhs / n) * ctx.joint_bits(a, self.rhs[0], t), a))
        out = []
        for _, a in sorted(scores)[: p.top_k]:
            lhs = tuple(c for c in rule.lhs if c[0] != a)
            if lhs not in self.seen:
                self.seen.add(lhs)
                history = list(rule.history) if p.inherit_history else []
                out.append(self.add(lhs, rule.rank, rule_id(list(rule.lhs), self.rhs), history, t))
        return out

    def _freeze(self, rule: Rule, state: str, n: int, xy: int, x: int, counts, t: int) -> None:
        rule.state = state
        rule.counts, rule.raw = self._live(rule, n, xy, x), (n, x, xy)
        rule.p_rhs = counts((), t)[0] / n if n else 0.0

    def finish(self, ctx: Context, n_xy, n_x) -> None:
        """Rules still active when the rows end."""
        none = np.zeros(max(1, len(ctx.batches)), np.int64)
        t, n = len(ctx.batches) - 1, ctx.rows_seen[-1]

        def counts(lhs: Pattern, at: int) -> tuple[int, int]:
            return int(n_xy.get(lhs, none)[at]), int(n_x.get(lhs, none)[at])

        for rule in self.rules:
            xy, x = counts(rule.lhs, t)
            self._freeze(rule, "EXHAUSTED", n, xy, x, counts, t)
            self.done.append(rule)
        self.rules, self.waiting = [], []

    def rows(self) -> list[dict]:
        as_item = lambda c: {"attr": c[0], "value": c[1], "is_wild": False}
        return [
            {
                "rule_id": rule_id(list(r.lhs), self.rhs),
                "lhs": [as_item(c) for c in r.lhs],
                "rhs": as_item(self.rhs),
                "combo_rank": r.rank,
                "gen_no": r.number,
                "parent_id": r.parent,
                "state": r.state,
                "counts": {"rc": r.counts[0], "ri": r.counts[1], "rv": r.counts[2], "penalised": r.penalised},
                "history": [float(h) for h in r.history],
                "rows_seen": r.raw[0],
                "n_x": r.raw[1],
                "n_xy": r.raw[2],
                "p_rhs": r.p_rhs,
            }
            for r in self.done
        ]


#: Columns of refined rules.
REFINED = (
    "rule_id string, lhs array<struct<attr:string,value:string,is_wild:boolean>>, "
    "rhs struct<attr:string,value:string,is_wild:boolean>, combo_rank int, gen_no bigint, parent_id string, state string, "
    "counts struct<rc:bigint,ri:bigint,rv:bigint,penalised:bigint>, history array<double>, rows_seen bigint, n_x bigint, "
    "n_xy bigint, p_rhs double"
)


def _schema(ddl: str) -> pa.Schema:
    return to_arrow_schema(StructType.fromDDL(ddl))


def _by_batch(lists: pa.ChunkedArray, batches: list[int]) -> np.ndarray:
    """Cumulative counts at each checkpoint, a row for each list of (batch, count)."""
    lists = pa.concat_arrays(lists.chunks) if lists.num_chunks else pa.array([], lists.type)
    out = np.zeros((len(lists), len(batches)), np.int64)
    flat = lists.flatten()
    owner = pc.list_parent_indices(lists).to_numpy(zero_copy_only=False)
    at = np.searchsorted(batches, pc.struct_field(flat, 0).to_numpy(zero_copy_only=False))
    np.add.at(out, (owner, at), pc.struct_field(flat, 1).to_numpy(zero_copy_only=False))
    return np.cumsum(out, axis=1)


def tables_of(rows: pa.Table, ctx: Context):
    """Cumulative counts of each pattern, and of its antecedent, at each checkpoint."""
    patterns = [ctx.constants.pattern(c) for c in rows.column("lhs").to_pylist()]
    both = [dict(zip(patterns, _by_batch(rows.column(c), ctx.batches))) for c in ("xy", "x")]
    if () in both[1]:  # every row meets the empty antecedent
        both[1][()] = np.array(ctx.rows_seen, np.int64)
    return both[0], both[1]


def grouped_refine(ctx: Context):
    """The final rules of one consequent condition, in one pass: for ``applyInArrow``."""
    schema = _schema(REFINED)

    def run(rows: pa.Table) -> pa.Table:
        group = Group(ctx.constants.items[rows.column("rhs")[0].as_py() - 1])
        counted = tables_of(rows, ctx)
        group.advance(ctx, *counted)
        group.finish(ctx, *counted)
        return pa.Table.from_pylist(group.rows(), schema=schema)

    return run


#: State of a group between waves.
WAVE = "rhs int, n_active bigint, state binary"


def _group_of(key: tuple, states: pa.Table, ctx: Context) -> Group:
    return pickle.loads(states.column("state")[0].as_py()) if len(states) else Group(ctx.constants.items[key[0].as_py() - 1])


def grouped_wave(ctx: Context, start: int):
    """Takes groups through the checkpoints from ``start``; state in, state out.

    The rows are the counts of all batches up to now.
    """
    schema = _schema(WAVE)

    def run(key: tuple, states: pa.Table, rows: pa.Table) -> pa.Table:
        group = _group_of(key, states, ctx)
        # a group whose condition was not seen before lives from the first checkpoint
        group.advance(ctx, *tables_of(rows, ctx), start if group.started else 0)
        return pa.Table.from_pylist(
            [{"rhs": key[0].as_py(), "n_active": group.n_active, "state": pickle.dumps(group)}], schema=schema
        )

    return run


def grouped_finish(ctx: Context):
    """Rules of all groups after the last wave."""
    schema = _schema(REFINED)

    def run(key: tuple, states: pa.Table, rows: pa.Table) -> pa.Table:
        if not len(states):
            return schema.empty_table()
        group = _group_of(key, states, ctx)
        group.finish(ctx, *tables_of(rows, ctx))
        return pa.Table.from_pylist(group.rows(), schema=schema)

    return run
