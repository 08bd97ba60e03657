"""DuckDB SQL for the catalogue's queries, written from the workloads' definitions."""

from __future__ import annotations

import re

from ..functions import similarity, text
from ..operators import semantics
from .workloads import FKS, NO_TRIPLE, STAR

FK_OF = {(t, c): p for t, c, p, _ in FKS}


def _q(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def star(inverse: bool) -> str:
    """WITH co (coll, role, size), ce (src, dst, n_edges, n_src, n_dst, max_out), from the tables' columns."""
    co, ce = [], []
    for t, cols in STAR.items():
        co.append(f"SELECT {_q(t)} AS coll, 'object' AS role, count(*) AS size FROM {t}")
        for c in cols:
            link = f"{t}.{c}"
            co.append(f"SELECT {_q(link)}, 'link', count({c}) FROM {t}")
            ce.append(f"SELECT {_q(t)} AS src, {_q(link)} AS dst, count({c}) AS n_edges, count({c}) AS n_src, count({c}) AS n_dst, 1 AS max_out FROM {t}")
            p = FK_OF.get((t, c))
            if p is None:
                co.append(f"SELECT {_q(link + '#')}, 'value', count({c}) FROM {t}")
                ce.append(f"SELECT {_q(link)}, {_q(link + '#')}, count({c}), count({c}), count({c}), 1 FROM {t}")
                continue
            ce.append(f"SELECT {_q(link)}, {_q(p)}, count({c}), count({c}), count(DISTINCT {c}), 1 FROM {t}")
            if inverse:
                back = f"{p}.inv_{c}"
                co.append(f"SELECT {_q(back)}, 'link', count({c}) FROM {t}")
                ce.append(f"SELECT {_q(p)}, {_q(back)}, count({c}), count(DISTINCT {c}), count({c}), (SELECT max(k) FROM (SELECT count(*) AS k FROM {t} WHERE {c} IS NOT NULL GROUP BY {c})) FROM {t}")
                ce.append(f"SELECT {_q(back)}, {_q(t)}, count({c}), count({c}), count({c}), 1 FROM {t}")
    return f"WITH RECURSIVE co AS MATERIALIZED ({' UNION ALL '.join(co)}),\nce AS MATERIALIZED ({' UNION ALL '.join(ce)}),\n"


#: Pairs of collections where the second is reached from the first, and edges with their flags.
REACH = """reach AS (SELECT src AS a, dst AS b FROM ce UNION SELECT r.a, ce.dst FROM reach r JOIN ce ON r.b = ce.src),
fe AS MATERIALIZED (SELECT ce.*, ce.n_dst::DOUBLE / co.size AS f, EXISTS (SELECT 1 FROM reach r WHERE r.a = ce.dst AND r.b = ce.src) AS cyc FROM ce JOIN co ON co.coll = ce.dst),
"""
ELIGIBLE = """el AS (SELECT coll FROM co WHERE size > 1 AND role <> 'value' AND (
  (SELECT count(*) FROM ce WHERE ce.src = co.coll) >= 2
  OR EXISTS (SELECT 1 FROM ce x JOIN co m ON m.coll = x.dst AND m.role <> 'value' JOIN ce y ON y.src = x.dst JOIN co l ON l.coll = y.dst AND l.role = 'value' WHERE x.src = co.coll))),
"""


def within(k: int) -> str:
    """d (a, b): b within distance k of a."""
    parts = ["SELECT src AS a, dst AS b FROM ce"]
    for n in range(2, k + 1):
        joins = " ".join(f"JOIN ce e{i} ON e{i}.src = e{i - 1}.dst" for i in range(2, n + 1))
        parts.append(f"SELECT e1.src, e{n}.dst FROM ce e1 {joins}")
    return f"d AS ({' UNION '.join(parts)})\n"


def rank(inverse: bool, kind: str, rounds: int = 150, damping: float = 0.85) -> str:
    weight = {"plain": "1.0", "edges": "n_edges", "nodes": "n_dst"}[kind]
    dangling = "1.0 / (SELECT count(*) FROM co)" if kind == "plain" else "co.size::DOUBLE / (SELECT sum(size) FROM co)"
    return star(inverse) + f"""m AS MATERIALIZED (
  SELECT a, b, sum(w) AS w FROM (
    SELECT dst AS a, src AS b, {weight}::DOUBLE / sum({weight}) OVER (PARTITION BY dst) AS w FROM ce
    UNION ALL SELECT r.coll, co.coll, {dangling} FROM co r CROSS JOIN co WHERE NOT EXISTS (SELECT 1 FROM ce WHERE ce.dst = r.coll)
    UNION ALL SELECT coll, coll, 0.0 FROM co) GROUP BY a, b),
x AS (SELECT 0 AS i, coll, 1.0::DOUBLE / (SELECT count(*) FROM co) AS s FROM co
  UNION ALL
  SELECT i + 1, b, {1 - damping}::DOUBLE / (SELECT count(*) FROM co) + {damping} * t FROM (SELECT x.i, m.b, sum(x.s * m.w) AS t FROM x JOIN m ON m.a = x.coll WHERE x.i < {rounds} GROUP BY x.i, m.b))
SELECT coll AS collection, round(s, 6) AS score FROM x WHERE i = {rounds}"""


def boundary(inverse: bool, kind: str) -> str:
    """(root, collection) for the seven tables as roots."""
    step = {"flood": "(max_out <= 1 OR f >= 0.5)", "acyclic": "(max_out <= 1 OR f >= 0.5) AND NOT cyc", "dag": "NOT cyc"}[kind]
    roots = ", ".join(f"({_q(t)})" for t in STAR)
    out = star(inverse) + REACH + f"r AS (SELECT t AS root, t AS coll FROM (VALUES {roots}) v(t) UNION SELECT r.root, fe.dst FROM r JOIN fe ON fe.src = r.coll WHERE {step})"
    if kind != "dag":
        return out + " SELECT root, coll AS collection FROM r"
    return out + """, g AS (SELECT r.root, r.coll FROM r JOIN co ON co.coll = r.coll AND co.role = 'value' AND co.size > 0
  UNION SELECT g.root, fe.src FROM g JOIN fe ON fe.dst = g.coll AND NOT fe.cyc JOIN r ON r.root = g.root AND r.coll = fe.src)
SELECT root, coll AS collection FROM g UNION SELECT root, root FROM r"""


def relations(roots: list[str], most: int = 12) -> str:
    names = ", ".join(map(_q, roots))
    show = "regexp_replace(d, '^.*[.]', '')"
    return star(True) + f"""p AS (SELECT ce.src AS src, ce.dst AS here, CASE WHEN ce.dst IN ({names}) THEN []::VARCHAR[] ELSE [ce.dst] END AS inner_ FROM ce WHERE ce.src IN ({names})
  UNION ALL SELECT p.src, ce.dst, CASE WHEN ce.dst IN ({names}) THEN p.inner_ ELSE list_append(p.inner_, ce.dst) END FROM p JOIN ce ON ce.src = p.here
  WHERE p.here NOT IN ({names}) AND len(p.inner_) < {most} AND NOT list_contains(p.inner_, ce.dst))
SELECT src, here AS dst, array_to_string(list_transform(inner_, lambda d: {show}), '.') AS label FROM p WHERE here IN ({names}) AND here <> src"""


def promoted(roots: list[str], least: int = 2) -> str:
    """Eligible collections that at least so many relations cross."""
    paths, _, _ = relations(roots).rpartition("\nSELECT")
    names = ", ".join(map(_q, roots))
    return paths.replace("WITH RECURSIVE ", "WITH RECURSIVE ", 1) + f", {ELIGIBLE.rstrip().rstrip(',')} SELECT c AS collection FROM (SELECT unnest(inner_) AS c FROM p WHERE here IN ({names}) AND here <> src) JOIN el ON el.coll = c GROUP BY 1 HAVING count(*) >= {least}"


def election(pair: str, e_max: int = 5, rounds: int = 150, damping: float = 0.85) -> str:
    """(rank, root, size, coverage) on the two-way star, one election after another.

    After an election, collections go whose nodes all have a parent among those that went; on these tables no collection goes in part before the elections end.
    """
    barring = pair[0].isdigit()
    out = [star(True) + REACH + "v AS MATERIALIZED (SELECT coll, size AS w FROM co WHERE role = 'value'),\nco1 AS MATERIALIZED (SELECT coll, role, size FROM co),\nfe1 AS MATERIALIZED (SELECT src, dst, n_edges, n_dst, max_out, f, cyc FROM fe)"]
    if barring:
        k, leaf = int(pair[0]), pair.endswith("leaf")
        out.append(within(k))
        out.append("ds AS MATERIALIZED (SELECT a, b FROM d" + (" JOIN co ON co.coll = b AND role = 'value'" if leaf else "") + ")")
    earlier: list[str] = []
    for i in range(1, e_max + 1):
        co, fe = ("co1", "fe1") if barring else (f"co{i}", f"fe{i}")
        if barring:
            out.append(f"s{i} AS (SELECT co.coll, count(ds.b)::DOUBLE AS s FROM co LEFT JOIN ds ON ds.a = co.coll GROUP BY 1)")
        elif pair == "dag":
            out.append(f"w{i} AS (SELECT coll AS here, size::DOUBLE AS v FROM {co} WHERE role = 'value' UNION ALL SELECT {fe}.src, w.v * {fe}.f FROM w{i} w JOIN {fe} ON {fe}.dst = w.here WHERE NOT {fe}.cyc)")
            out.append(f"s{i} AS MATERIALIZED (SELECT c.coll, coalesce(sum(v), 0) AS s FROM {co} c LEFT JOIN w{i} ON here = c.coll GROUP BY 1)")
        else:
            data = pair.startswith("data")
            live = f"(SELECT * FROM {co}" + (" WHERE size > 0)" if data else ")")
            weight, share = ("n_edges", f"c.size::DOUBLE / (SELECT sum(size) FROM {live})") if data else ("1.0", f"1.0 / (SELECT count(*) FROM {live})")
            out.append(f"""m{i} AS MATERIALIZED (SELECT a, b, sum(w) AS w FROM (
  SELECT dst AS a, src AS b, {weight}::DOUBLE / sum({weight}) OVER (PARTITION BY dst) AS w FROM {fe}
  UNION ALL SELECT r.coll, c.coll, {share} FROM {live} r CROSS JOIN {live} c WHERE NOT EXISTS (SELECT 1 FROM {fe} e WHERE e.dst = r.coll)
  UNION ALL SELECT coll, coll, 0.0 FROM {live}) GROUP BY a, b)""")
            out.append(f"""x{i} AS (SELECT 0 AS i, coll, 1.0::DOUBLE / (SELECT count(*) FROM {live}) AS s FROM {live}
  UNION ALL SELECT i + 1, b, {1 - damping}::DOUBLE / (SELECT count(*) FROM {live}) + {damping} * t FROM (SELECT x.i, m.b, sum(x.s * m.w) AS t FROM x{i} x JOIN m{i} m ON m.a = x.coll WHERE x.i < {rounds} GROUP BY x.i, m.b))""")
            out.append(f"s{i} AS MATERIALIZED (SELECT coll, s FROM x{i} WHERE i = {rounds})")
        kids = f"SELECT 1 FROM {fe} x JOIN {co} m ON m.coll = x.dst AND m.role <> 'value' AND m.size > 0 JOIN {fe} y ON y.src = x.dst JOIN {co} l ON l.coll = y.dst AND l.role = 'value' WHERE x.src = c.coll"
        able = f"c.size > 1 AND c.role <> 'value' AND ((SELECT count(*) FROM {fe} x JOIN {co} m ON m.coll = x.dst AND m.size > 0 WHERE x.src = c.coll) >= 2 OR EXISTS ({kids}))"
        gone = " UNION ALL ".join(earlier) or "SELECT NULL WHERE false"
        before = f" AND coalesce((SELECT c FROM k{i - 1}), 1) < 1" if i > 1 else ""
        out.append(f"r{i} AS MATERIALIZED (SELECT c.coll, c.size FROM {co} c JOIN s{i} USING (coll) WHERE {able} AND c.coll NOT IN ({gone}){before} ORDER BY round(s, 12) DESC, c.size DESC, c.coll LIMIT 1)")
        step = "(e.max_out <= 1 OR e.f >= 0.5)" + (" AND NOT e.cyc" if pair.endswith("acyclic") else "")
        if barring:
            out.append(f"b{i} AS MATERIALIZED (SELECT coll FROM r{i} UNION SELECT b FROM ds JOIN r{i} ON a = coll)")
            earlier.append(f"SELECT coll FROM b{i}")
        else:
            if pair == "dag":
                out.append(f"g{i} AS (SELECT coll FROM r{i} UNION SELECT e.dst FROM g{i} JOIN {fe} e ON e.src = g{i}.coll WHERE NOT e.cyc)")
                out.append(f"b{i} AS (SELECT g.coll FROM g{i} g JOIN {co} c ON c.coll = g.coll AND c.role = 'value' AND c.size > 0 UNION SELECT e.src FROM b{i} b JOIN {fe} e ON e.dst = b.coll AND NOT e.cyc JOIN g{i} g ON g.coll = e.src)")
                step = "NOT e.cyc"
            else:
                out.append(f"b{i} AS (SELECT coll FROM r{i} UNION SELECT e.dst FROM b{i} b JOIN {fe} e ON e.src = b.coll JOIN {co} c ON c.coll = e.dst WHERE {step} AND c.size > 0 AND e.dst NOT IN ({gone}))")
            earlier.append(f"SELECT coll FROM r{i}")
            out.append(f"d{i} AS (SELECT coll FROM r{i} UNION SELECT e.dst FROM d{i} d JOIN {fe} e ON e.src = d.coll JOIN {co} c ON c.coll = e.dst JOIN b{i} b ON b.coll = e.dst WHERE {step} AND e.n_dst = c.size AND e.dst NOT IN ({gone}))")
            out.append(f"co{i + 1} AS MATERIALIZED (SELECT coll, role, CASE WHEN coll IN (SELECT coll FROM d{i}) THEN 0 ELSE size END AS size FROM {co})")
            out.append(f"fe{i + 1} AS MATERIALIZED (SELECT * FROM {fe} WHERE src NOT IN (SELECT coll FROM d{i}) AND dst NOT IN (SELECT coll FROM d{i}))")
        owned = " UNION ".join(f"SELECT coll FROM b{j}" for j in range(1, i + 1))
        out.append(f"k{i} AS MATERIALIZED (SELECT coalesce(sum(w), 0)::DOUBLE / (SELECT sum(w) FROM v) AS c FROM v WHERE coll IN ({owned}) AND EXISTS (SELECT 1 FROM r{i}))")
    rows = " UNION ALL ".join(f"SELECT {i} AS rank, coll AS root, size, round((SELECT c FROM k{i}), 6) AS coverage FROM r{i}" for i in range(1, e_max + 1))
    return ",\n".join(out) + f"\nSELECT rank, root, size, coverage FROM ({rows})"


def triples() -> str:
    """WITH t (s, p, o, k): the star's triples."""
    fk = {c: p for _, c, p, _ in FKS}
    parts = []
    for t, cols in STAR.items():
        s = f"'{t}/' || {cols[0]}" if t != "lineitem" else "'lineitem/' || " + " || '/' || ".join(cols[:4])
        kind = "'Part_' || p_type" if t == "part" else _q({"orders": "Order", "lineitem": "LineItem"}.get(t, t.capitalize()))
        parts.append(f"SELECT {s} AS s, 'rdf:type' AS p, {kind} AS o, 'resource' AS k FROM {t}")
        for c in cols:
            if c in fk:
                parts.append(f"SELECT {s}, '{c}', '{fk[c]}/' || {c}, 'resource' FROM {t} WHERE {c} IS NOT NULL")
            elif c not in NO_TRIPLE:
                parts.append(f"SELECT {s}, '{c}', CAST({c} AS VARCHAR), 'literal' FROM {t} WHERE {c} IS NOT NULL")
    return f"WITH RECURSIVE t AS MATERIALIZED (SELECT DISTINCT * FROM ({' UNION ALL '.join(parts)})),\n"


DOCUMENT_TRIPLES = "WITH RECURSIVE t AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT 'document/' || d.doc_id AS s, '{c}' AS p, CAST({c} AS VARCHAR) AS o FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id WHERE {c} IS NOT NULL" for c in ("lang", "source", "n_chars", "quality", "toxic")) + "),\n"
#: Sets of labels by node and their cliques, from a relation s (node, label).
CLIQUES = """sets AS MATERIALIZED (SELECT DISTINCT list_sort(list(DISTINCT label)) AS l FROM s GROUP BY node),
pairs AS MATERIALIZED (SELECT DISTINCT x AS a, y AS b FROM (SELECT unnest(l) AS x, l FROM sets), unnest(l) AS u(y)),
cl AS (SELECT a, b FROM pairs UNION SELECT cl.a, pairs.b FROM cl JOIN pairs ON cl.b = pairs.a),
clique AS MATERIALIZED (SELECT a AS label, min(b) AS clique FROM cl GROUP BY a)
"""


def order_paths(fused: bool) -> str:
    base = "map"
    o, i = "map.orders.array", "map.orders.array.map"
    items = f"{i}.items.array"
    top = items if fused else f"{i}.top_items.array"
    return f"""WITH k AS (SELECT l_orderkey, count(*) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY 1), p AS (
SELECT '{base}' AS path, count(*) AS n FROM customer
UNION ALL SELECT '{o}', count(*) FROM customer
UNION ALL SELECT '{i}', count(*) FROM orders
UNION ALL SELECT '{items}', count(*) FROM orders
UNION ALL SELECT '{i}.top_items.array', count(*) FROM orders
UNION ALL SELECT '{items}.map', sum(n) FROM k
UNION ALL SELECT '{top}.map', sum(least(n, 2)) FROM k)
SELECT path AS path_class, CAST(sum(n) AS BIGINT) AS n FROM p GROUP BY 1"""


#: Elections on documents whose order is known: which maps are elected, with sizes and coverage from the tables. Turns have 3 values, conversations 1; customers and orders 5, items 10, and of an order's items two are there twice.
TREE_ELECTIONS = {
    "conversations": "WITH n AS (SELECT count(*) AS t, count(DISTINCT conv_id) AS c FROM conversations) SELECT 1 AS rank, 'map.turns.array.map' AS root, t AS size, round(3 * t / (3 * t + c)::DOUBLE, 6) AS coverage FROM n UNION ALL SELECT 2, 'map', c, 1.0 FROM n",
    "json": """WITH k AS (SELECT count(*) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY l_orderkey),
n AS (SELECT (SELECT count(*) FROM customer) AS c, (SELECT count(*) FROM orders) AS o, sum(n)::BIGINT AS i, sum(least(n, 2))::BIGINT AS t FROM k),
v AS (SELECT *, round((5 * o + 10 * (i + t)) / (5 * (c + o) + 10 * (i + t))::DOUBLE, 6) AS cov FROM n)
SELECT 1 AS rank, 'map.orders.array.map' AS root, o AS size, cov AS coverage FROM v UNION ALL SELECT 2, 'map.orders.array.map.items.array.map', t, cov FROM v UNION ALL SELECT 3, 'map', c, 1.0 FROM v""",
}


def _words(name: str) -> list[str]:
    """Keywords of a name, taken apart into words of the lexicon."""
    spaced = re.sub(r"([A-Z]+)([A-Z][a-z])", r"\1 \2", re.sub(r"([a-z0-9])([A-Z])", r"\1 \2", name))
    one = "(" + "|".join(sorted(similarity.VOCABULARY, key=lambda w: (-len(w), w))) + ")(?:s$)?"
    out: list[str] = []
    for w in re.sub(r"[^A-Za-z0-9]+", " ", spaced).lower().split():
        out += re.findall(one, w) if re.fullmatch(f"({one})+", w) else [w]
    return out


def _list(xs) -> str:
    return "[" + ", ".join(map(_q, xs)) + "]::VARCHAR[]"


def _similar(left: str, right: str) -> str:
    """(a, b, sim) of two relations (name, w)."""
    return f"SELECT x.name AS a, y.name AS b, sum(CASE WHEN x.w = y.w THEN 1.0 ELSE coalesce(list_cosine_similarity(lx.v, ly.v), 0) END) AS sim FROM {left} x CROSS JOIN {right} y LEFT JOIN lex lx ON lx.word = x.w LEFT JOIN lex ly ON ly.word = y.w GROUP BY 1, 2"


def _names(names) -> str:
    return "(SELECT * FROM (VALUES " + ", ".join(f"({_q(n)}, {_q(w)})" for n in sorted(set(names)) for w in _words(n)) + ") n(name, w))"


def pair_scores(entities: dict[str, list[str]], table_of: dict[str, str], signals=("names", "types")) -> str:
    """WITH lex (word, v), sc (entity, property, prop, score, supp, domain), from the columns of the entities' tables and the properties given by hand."""
    lex = ", ".join(f"({_q(w)}, {v}::FLOAT[]::DOUBLE[])" for w, v in similarity.vectors())
    place = r"(SELECT '\b(?:' || string_agg(DISTINCT r_name, '|') || ')\b' FROM region)"
    cells = []
    for t, cols in entities.items():
        for c in cols:
            v = f"coalesce(CAST({c} AS VARCHAR), '')"
            size = lambda p: f"coalesce(sum(list_sum(list_transform(regexp_extract_all({v}, {p}), lambda z: length(z)))), 0)"  # noqa: E731, B023
            kinds = ", ".join(f"{t2}: {size(p)}" for t2, p in sorted([*((k, _q(x)) for k, x in text.PATTERNS.items()), ("Number", _q(text.NUMBER)), ("Place", place)]))
            cells.append(f"SELECT {_q(t)} AS entity, {_q(c)} AS property, count({c})::DOUBLE / count(*) AS supp, sum(length({v}))::DOUBLE AS total, {{{kinds}}} AS l FROM {table_of.get(t, t)}")
    known = ", ".join(f"({_q(p)}, {_list(d)}, {_list(r)})" for p, d, r in semantics.MANUAL)
    each = " ".join(f"WHEN '{k}' THEN l.{k}" for k in [*text.PATTERNS, "Number", "Place"])
    score = {("names", "types"): "CASE WHEN t <> 0 THEN (sim + t) / 2 ELSE sim END", ("names",): "sim", ("types",): "t"}[tuple(signals)]
    return f"""WITH lex(word, v) AS (VALUES {lex}), pr AS MATERIALIZED ({' UNION ALL '.join(cells)}), kn(prop, domain, range_) AS (VALUES {known}),
si AS ({_similar(_names(c for cols in entities.values() for c in cols), _names(p for p, _, _ in semantics.MANUAL))}),
sc AS (SELECT entity, property, prop, supp, domain, {score} AS score FROM (
  SELECT entity, property, prop, supp, domain, sim, CASE WHEN len(range_) > 0 AND total > 0 THEN list_sum(list_transform(range_, lambda k: (CASE k {each} ELSE 0 END)::DOUBLE)) / (len(range_) * total) ELSE 0 END AS t
  FROM pr JOIN si ON a = property JOIN kn ON prop = b))"""


def classes(entities: dict[str, list[str]], table_of: dict[str, str], signals: tuple[str, ...], alpha: float = 0.8, theta: float = 0.3) -> str:
    """(entity, class): the classes with the highest sum of kind scores and votes. All seed classes are under one, so of tied ones none is under another; a tie goes to the only type that naming properties mention."""
    by = tuple(x for x in signals if x != "kinds") or ("names",)
    kinds, votes = "kinds" in signals, any(x != "kinds" for x in signals)
    parts = []
    if kinds:
        parts.append(f"SELECT a AS entity, b AS class, sim AS s FROM ({_similar(_names(entities), _names(semantics.SEEDS))})")
    if votes:
        parts.append(f"SELECT entity, unnest(domain) AS class, supp * score / len(domain) AS s FROM sc WHERE score > {alpha}")
    naming = [c for cols in entities.values() for c in cols if {"name", "label", "title"} & set(_words(c))]
    types = "list_filter([" + ", ".join(f"CASE WHEN l.{k} > 0 THEN '{k}' END" for k in [*text.PATTERNS, "Place"]) + "], lambda k: k IS NOT NULL)"
    return pair_scores(entities, table_of, by) + f""", al AS ({' UNION ALL '.join(parts)}), su AS (SELECT entity, class, sum(s) AS s FROM al GROUP BY 1, 2),
tp AS (SELECT entity, class FROM (SELECT *, rank() OVER (PARTITION BY entity ORDER BY round(s, 9) DESC) AS r FROM su) WHERE r = 1 AND s > {theta}),
id AS (SELECT entity, list_distinct(flatten(list({types}))) AS t FROM pr WHERE property IN ({', '.join(map(_q, naming)) or 'NULL'}) GROUP BY 1),
ch AS (SELECT entity, count(*) AS n, string_agg(class, '+' ORDER BY class) AS c FROM tp GROUP BY 1)
SELECT e.entity, coalesce(CASE WHEN ch.n > 1 AND len(id.t) = 1 THEN id.t[1] ELSE ch.c END, {_q(semantics.ROOT)}) AS class FROM (VALUES {', '.join(f'({_q(t)})' for t in entities)}) e(entity) LEFT JOIN ch ON ch.entity = e.entity LEFT JOIN id ON id.entity = e.entity"""
