"""Common table expressions of the oracle SQL, put together by what they need."""

from __future__ import annotations

from itertools import combinations

from condrules.sources.workloads import FLAT12, FLAT12_SQL

_EDGES = list(combinations(range(4), 2))


def _long(rel: str, attrs: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT row_id, '{a}' AS attr, {a} AS value FROM {rel}" for a in attrs)


_MOST_OF = ", ".join(f"m{i}{j}.mi AS e{i}{j}" for i, j in _EDGES)
_SUM = " + ".join(f"e{i}{j}" for i, j in _EDGES)
_JOINS = " ".join(f"JOIN mi m{i}{j} ON m{i}{j}.a = x{i}.attr AND m{i}{j}.b = x{j}.attr" for i, j in _EDGES)


def _subsets() -> str:
    parts = []
    for z in range(4):
        names = " || ',' || ".join(f"x{i}" for i in range(4) if i != z)
        parts.append(f"SELECT rank, {z} AS z, {names} AS s FROM ranked")
    return " UNION ALL ".join(parts)


def _covered() -> str:
    terms = []
    for i, j in _EDGES:
        outside = [z for z in range(4) if z not in (i, j)]
        test = " OR ".join(f"o{z}" for z in outside)
        terms.append(f"CASE WHEN {test} THEN e{i}{j} ELSE 0 END")
    return " + ".join(terms)


GOLD = [
    ("g1", "c_nation", "NATION_1", "c_nationkey", "1"),
    ("g2", "c_nationkey", "2", "c_nation", "NATION_2"),
    ("g3", "c_nation", "NATION_3", "c_region", "EUROPE"),
    ("g4", "c_nationkey", "4", "c_region", "MIDDLE EAST"),
    ("g5", "l_returnflag", "A", "l_linestatus", "F"),
    ("g6", "ship_quarter", "1995Q1", "ship_year", "1995"),
]
_GOLD_ROWS = ", ".join(str(g) for g in GOLD)

_HASH = "CAST('0x' || substr(md5('1/{what}|' || CAST(row_id AS VARCHAR) || '|{a}'), 1, 8) AS BIGINT)"
_DOMAINS = ", ".join(f"list_sort(list(DISTINCT {a})) AS d_{a}" for a in FLAT12)


def _replaced(a: str) -> str:
    j = f"{_HASH.format(what='new', a=a)} % (len(d_{a}) - 1) + 1"
    other = f"CASE WHEN d_{a}[{j}] < {a} THEN d_{a}[{j}] ELSE d_{a}[{j} + 1] END"
    return f"CASE WHEN {_HASH.format(what='hit', a=a)} < {int(0.1 * 2**32)} AND len(d_{a}) > 1 THEN {other} ELSE {a} END AS {a}"


_REPLACED = ", ".join(map(_replaced, FLAT12))

CTES: dict[str, tuple[str, tuple[str, ...]]] = {
    "w3": (FLAT12_SQL.strip(), ()),
    "long": (f"long AS ({_long('w3', FLAT12)})", ("w3",)),
    "tot": ("tot AS (SELECT count(*) AS t FROM w3)", ("w3",)),
    "vc": ("vc AS (SELECT attr, value, count(*) AS n FROM long GROUP BY attr, value)", ("long",)),
    "freq": ("freq AS (SELECT attr, value, n, n * 1.0 / t AS freq FROM vc, tot WHERE n * 1.0 / t > 0.03)", ("vc", "tot")),
    "pc": (
        "pc AS (SELECT a.attr AS a, b.attr AS b, a.value AS va, b.value AS vb, count(*) AS n FROM long a JOIN long b "
        "ON a.row_id = b.row_id AND a.attr < b.attr GROUP BY a.attr, b.attr, a.value, b.value)",
        ("long",),
    ),
    "ent": ("ent AS (SELECT attr, -sum(n * 1.0 / t * log2(n * 1.0 / t)) AS bits FROM vc, tot GROUP BY attr)", ("vc", "tot")),
    "jent": ("jent AS (SELECT a, b, -sum(n * 1.0 / t * log2(n * 1.0 / t)) AS bits FROM pc, tot GROUP BY a, b)", ("pc", "tot")),
    "mi": (
        "mi AS (SELECT a, b, p.bits + q.bits - j.bits AS mi FROM jent j JOIN ent p ON p.attr = a JOIN ent q ON q.attr = b)",
        ("jent", "ent"),
    ),
    "att": ("att AS (SELECT DISTINCT attr FROM vc)", ("vc",)),
    "scored": (
        f"scored AS (SELECT x0, x1, x2, x3, x0 || ',' || x1 || ',' || x2 || ',' || x3 AS attrs, "
        f"{', '.join(f'e{i}{j}' for i, j in _EDGES)}, {_SUM} AS total, round(({_SUM}) / 6, 12) AS strength FROM ("
        f"SELECT x0.attr AS x0, x1.attr AS x1, x2.attr AS x2, x3.attr AS x3, {_MOST_OF} FROM att x0 JOIN att x1 ON x1.attr > x0.attr "
        f"JOIN att x2 ON x2.attr > x1.attr JOIN att x3 ON x3.attr > x2.attr {_JOINS}))",
        ("att", "mi"),
    ),
    "ranked": (
        "ranked AS (SELECT *, row_number() OVER (ORDER BY strength DESC, attrs) AS rank FROM scored WHERE strength > 0.5)",
        ("scored",),
    ),
    "decided": (
        f"subsets AS ({_subsets()}), earlier AS (SELECT rank, "
        + ", ".join(f"bool_or(z = {z} AND first < rank) AS o{z}" for z in range(4))
        + " FROM (SELECT rank, z, min(rank) OVER (PARTITION BY s) AS first FROM subsets) GROUP BY rank), "
        f"decided AS (SELECT r.*, round(({_covered()}) / total, 12) AS overlap FROM ranked r JOIN earlier e ON r.rank = e.rank)",
        ("ranked",),
    ),
    "gold": (f"gold(rule, la, lv, ra, rv) AS (VALUES {_GOLD_ROWS})", ()),
    "cnr": (
        "cnr AS (SELECT c_custkey AS row_id, n_name AS nation, CAST(n_nationkey AS VARCHAR) AS nationkey, r_name AS region, "
        "c_mktsegment AS segment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)",
        (),
    ),
    "cnrlong": (f"cnrlong AS ({_long('cnr', ['nation', 'nationkey', 'region', 'segment'])})", ("cnr",)),
    "dom": (
        "dom AS (SELECT attr, value, row_number() OVER (PARTITION BY attr ORDER BY value) - 1 AS i, "
        "count(*) OVER (PARTITION BY attr) AS size FROM (SELECT DISTINCT attr, value FROM cnrlong))",
        ("cnrlong",),
    ),
    "truth": (
        "hits AS (SELECT l.row_id, l.attr, l.value AS clean, d.i, d.size, "
        "CAST('0x' || substr(md5('1/new|' || CAST(row_id AS VARCHAR) || '|' || l.attr), 1, 8) AS BIGINT) AS h "
        "FROM cnrlong l JOIN dom d ON d.attr = l.attr AND d.value = l.value WHERE size > 1 AND "
        "CAST('0x' || substr(md5('1/hit|' || CAST(row_id AS VARCHAR) || '|' || l.attr), 1, 8) AS BIGINT) < 1288490188), "
        "truth AS (SELECT h.row_id, h.attr, h.clean, d.value AS dirty FROM hits h JOIN dom d "
        "ON d.attr = h.attr AND d.i = h.h % (h.size - 1) + CASE WHEN h.h % (h.size - 1) < h.i THEN 0 ELSE 1 END)",
        ("dom", "cnrlong"),
    ),
    "dirty": (
        "dirty AS (SELECT row_id, "
        + ", ".join(
            f"coalesce(max(CASE WHEN attr = '{a}' THEN dirty END), max(CASE WHEN attr = '{a}' THEN value END)) AS {a}"
            for a in ("nation", "nationkey", "region", "segment")
        )
        + " FROM (SELECT l.row_id, l.attr, l.value, t.dirty FROM cnrlong l LEFT JOIN truth t "
        "ON t.row_id = l.row_id AND t.attr = l.attr) GROUP BY row_id)",
        ("truth", "cnrlong"),
    ),
    "w3dirty": (f"w3dom AS (SELECT {_DOMAINS} FROM w3), w3dirty AS (SELECT row_id, {_REPLACED} FROM w3, w3dom)", ("w3",)),
    "batched": (
        "batched AS (SELECT *, 1 + CAST('0x' || substr(md5('7|' || CAST(row_id AS VARCHAR)), 1, 8) AS BIGINT) % 12 AS batch_no FROM w3)",
        ("w3",),
    ),
}


def with_(body: str, *needs: str) -> str:
    """``body`` behind the expressions it needs, each after its own needs."""
    order: list[str] = []

    def visit(name: str) -> None:
        for need in CTES[name][1]:
            visit(need)
        if name not in order:
            order.append(name)

    for name in needs:
        visit(name)
    return "WITH " + ",\n".join(CTES[n][0] for n in order) + "\n" + body if order else body
