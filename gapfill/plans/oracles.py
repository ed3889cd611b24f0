"""DuckDB SQL that answers the registered queries independently of the engine.

Graph queries list all acyclic paths with a recursive query over the declared relationships and then compare labels;
composition, tiers and lengths are written out as SQL rules.
"""

from __future__ import annotations

from gapfill.functions.kinds import CON_PRESETS, GLYPHS, GROUPS, INVERSE, ORDER_PRESETS, PARTIAL_PRESETS
from gapfill.sources.catalogs import ASKED_DIGIT, COMMERCE, INTENTS, LOG_EXPRESSIONS, PRIMITIVES, SAMPLE_EXPRESSIONS


def values(rows) -> str:
    lit = lambda v: "NULL" if v is None else str(v) if isinstance(v, int) else "'" + v.replace("'", "''") + "'"
    return "VALUES " + ", ".join("(" + ", ".join(map(lit, r)) + ")" for r in rows)


def edge_rows(rels=COMMERCE, exclude=(), roots=()):
    """Declared relationships and their inverses: src, dst, kind, name, sink, glyph."""
    out = []
    for src, kind, dst, *names in rels:
        sink = int(dst in PRIMITIVES)
        out.append((src, dst, kind, names[0] if names else dst, sink, GLYPHS[kind]))
        if not sink:
            out.append((dst, src, INVERSE[kind], names[1] if len(names) > 1 else src, 0, GLYPHS[INVERSE[kind]]))
    gone = set(exclude) - set(roots)
    return [r for r in out if r[0] not in gone and r[1] not in gone]


def plain_rule(a: str, b: str) -> str:
    return f"""CASE WHEN {a} = 1 THEN {b} WHEN {b} = 1 THEN {a}
      WHEN {a} = 2 AND {b} = 2 THEN 2 WHEN {a} = 2 THEN {b} + 6 WHEN {b} = 2 THEN {a} + 6
      WHEN {a} = {b} AND {a} IN (3, 4) THEN {a}
      WHEN ({a}, {b}) IN ((3, 4), (3, 6), (6, 4)) THEN 6
      WHEN ({a}, {b}) IN ((4, 3), (4, 7), (7, 3)) THEN 7 ELSE 8 END"""


def con_cte(preset: str = "standard") -> str:
    c = "c"
    if preset == "no_share":
        c = "CASE WHEN c IN (6, 7) THEN 8 WHEN c IN (12, 13) THEN 14 ELSE c END"
    elif preset == "no_possibly":
        c = "CASE WHEN c > 8 THEN c - 6 ELSE c END"
    return f"""kinds AS (SELECT unnest(range(1, 15))::INT AS k),
    flat AS (SELECT k, CASE WHEN k > 8 THEN k - 6 ELSE k END AS p, k > 8 AS maybe FROM kinds),
    con0 AS (SELECT x.k AS a, y.k AS b, {plain_rule("x.p", "y.p")} AS c0, x.maybe OR y.maybe AS maybe FROM flat x, flat y),
    con1 AS (SELECT a, b, (CASE WHEN maybe AND c0 BETWEEN 3 AND 8 THEN c0 + 6 ELSE c0 END)::INT AS c FROM con0),
    con AS (SELECT a, b, ({c})::INT AS c FROM con1)"""


def tier_rule(kind: str, preset: str = "tied_assoc_share") -> str:
    part, assoc, share, indirect = ORDER_PRESETS[preset]
    return f"CASE WHEN {kind} IN (1, 2) THEN 0 WHEN {kind} IN (3, 4, 9, 10) THEN {part} WHEN {kind} IN (5, 11) THEN {assoc} WHEN {kind} IN (6, 7, 12, 13) THEN {share} ELSE {indirect} END"


LENGTH_STEP = """(CASE WHEN e.kind > 2 THEN 1 ELSE 0 END
        + CASE WHEN (w.last = 1 AND e.kind = 2) OR (w.last = 2 AND e.kind = 1) THEN 1
               WHEN w.last = e.kind AND e.kind IN (3, 4) THEN -1 ELSE 0 END)"""


def walk_cte(exprs=SAMPLE_EXPRESSIONS, rels=COMMERCE, con="standard", order="tied_assoc_share", exclude=(), length="semantic", node=False) -> str:
    """CTEs up to `paths`: query_id, txt, kind, len, tier, steps, kinds of every consistent acyclic path."""
    step = LENGTH_STEP if length == "semantic" else "1"
    hit = "e.dst = w.target" if node else "e.name = w.target"
    return f"""WITH RECURSIVE e(src, dst, kind, name, sink, glyph) AS ({values(edge_rows(rels, exclude, [x[1] for x in exprs]))}),
    q(query_id, root, target) AS ({values(exprs)}),
    {con_cte(con)},
    walk AS (
      SELECT query_id, root, target, root AS node, root AS txt, [root] AS visited, 1 AS kind, 0 AS len, NULL::INT AS last,
             []::VARCHAR[] AS steps, []::INT[] AS kinds, false AS hit, 0 AS sink FROM q
      UNION ALL
      SELECT w.query_id, w.root, w.target, e.dst, w.txt || e.glyph || e.name, list_append(w.visited, e.dst), c.c,
             w.len + {step}, e.kind, list_append(w.steps, e.src || e.glyph || e.name || '>' || e.dst), list_append(w.kinds, e.kind), {hit}, e.sink
      FROM walk w JOIN e ON e.src = w.node AND w.sink = 0 AND NOT list_contains(w.visited, e.dst)
      JOIN con c ON c.a = w.kind AND c.b = e.kind),
    paths AS (SELECT query_id, root, target, txt, kind, len, {tier_rule("kind", order)} AS tier, steps, kinds FROM walk WHERE hit)"""


def preempted(source: str, out: str, own: bool = True) -> str:
    nearer = "" if own else "AND len(p1.kinds) > 1 AND p1.kinds[len(p1.kinds) - 1] = 1"
    return f"""{out} AS (SELECT * FROM {source} p2 WHERE NOT EXISTS (
      SELECT 1 FROM {source} p1 WHERE p1.query_id = p2.query_id AND len(p2.steps) > len(p1.steps)
        AND p1.kinds[-1] <> 1 AND p2.kinds[-1] <> 1 {nearer}
        AND p2.steps[1:len(p1.steps) - 1] = p1.steps[1:len(p1.steps) - 1]
        AND len(list_filter(p2.kinds[len(p1.steps):len(p2.steps) - 1], lambda k: k <> 1)) = 0))"""


def best(source: str, out: str, e: str = "1", kind: bool = True, length: bool = True) -> str:
    tier, ln = ("tier" if kind else "0"), ("len" if length else "0")
    return f"""{out}_t AS (SELECT *, min({tier}) OVER (PARTITION BY query_id) AS top FROM {source}),
    {out}_r AS (SELECT *, dense_rank() OVER (PARTITION BY query_id ORDER BY {ln}) AS place FROM {out}_t WHERE {tier} = top),
    {out} AS (SELECT * EXCLUDE (top, place) FROM {out}_r WHERE place <= {e})"""


SELECT = "SELECT query_id, txt AS path, kind::INT AS kind, len::INT AS length"


def complete(e: int = 1, preempt: str = "after", kind: bool = True, use_length: bool = True, select: str = SELECT, own: bool = True, **walk) -> str:
    if preempt == "before":
        tail = f"{preempted('paths', 'p1', own)}, {best('p1', 'p2', str(e), kind, use_length)}"
    elif preempt == "after":
        tail = f"{best('paths', 'p1', str(e), kind, use_length)}, {preempted('p1', 'p2', own)}"
    else:
        tail = best("paths", "p2", str(e), kind, use_length)
    return f"{walk_cte(**walk)}, {tail} {select} FROM p2"


def beats_rule(a: str, b: str, preset: str) -> str:
    """Whether kind `a` is better than kind `b` in a partial order."""
    among = lambda x, group: f"{x} IN ({', '.join(map(str, GROUPS[group]))})"
    return "(" + " OR ".join(f"({among(a, better)} AND {among(b, worse)})" for better, worse in PARTIAL_PRESETS[preset]) + ")"


def complete_partial(preset: str, e: int = 1) -> str:
    """Best completions under a partial order: no path of a better kind, and the length among the E lowest of those left."""
    return f"""{walk_cte()}, top AS (SELECT * FROM paths p WHERE NOT EXISTS (SELECT 1 FROM paths x WHERE x.query_id = p.query_id AND {beats_rule("x.kind", "p.kind", preset)})),
    ranked AS (SELECT *, dense_rank() OVER (PARTITION BY query_id ORDER BY len) AS place FROM top),
    p1 AS (SELECT * EXCLUDE (place) FROM ranked WHERE place <= {e}), {preempted('p1', 'p2')} {SELECT} FROM p2"""


def conflicts(preset: str) -> str:
    better = lambda a, b: beats_rule(f"{a}.k", f"{b}.k", preset)
    free = lambda a, b: f"NOT {better(a, b)} AND NOT {better(b, a)}"
    return f"""WITH kinds AS (SELECT unnest(range(1, 15))::INT AS k) SELECT '{preset}' AS preset, a.k AS a, b.k AS b, c.k AS c FROM kinds a, kinds b, kinds c
      WHERE {better("a", "b")} AND {free("a", "c")} AND {free("b", "c")}"""


def effectiveness_by_preset(e: int) -> str:
    """Mean recall and precision of the sample expressions for each order and composition preset."""
    parts = []
    for con in CON_PRESETS:
        for order in (*ORDER_PRESETS, *PARTIAL_PRESETS):
            if order in PARTIAL_PRESETS and con != "standard":
                continue
            found = complete_partial(order, e) if order in PARTIAL_PRESETS else complete(e, order=order, con=con)
            parts.append(f"""SELECT '{order}' AS ordering, '{con}' AS composition, q.query_id, u.n AS n_u, coalesce(s.n, 0) AS n_s, coalesce(s.b, 0) AS n_b
              FROM ({values([(x[0],) for x in SAMPLE_EXPRESSIONS])}) q(query_id)
              LEFT JOIN (SELECT query_id, count(*) AS n FROM ({values(INTENTS)}) u(query_id, path) GROUP BY 1) u USING (query_id)
              LEFT JOIN (SELECT f.query_id, count(*) AS n, count(u.path) AS b FROM ({found}) f
                LEFT JOIN ({values(INTENTS)}) u(query_id, path) ON u.query_id = f.query_id AND u.path = f.path GROUP BY 1) s USING (query_id)""")
    return f"""SELECT ordering, composition, round(avg(n_b / n_u), 6) AS recall, round(avg(CASE WHEN n_s > 0 THEN n_b / n_s END), 6) AS precision, sum(n_s)::BIGINT AS n_returned
      FROM ({" UNION ALL ".join(parts)}) GROUP BY 1, 2"""


#: How many objects or values each best completion of the sample expressions reaches.
TARGET_COUNTS = {
    "customer@>party.name": "SELECT count(DISTINCT c_name) FROM customer",
    "urgent_open_order@>open_order@>orders.customer@>party.name": "SELECT count(DISTINCT c_name) FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'O' AND o_orderpriority = '1-URGENT'",
    "region$>nation.party.acctbal": "SELECT count(DISTINCT x) FROM (SELECT c_acctbal AS x FROM customer UNION SELECT s_acctbal FROM supplier)",
    "lineitem.part.name": "SELECT count(DISTINCT p_name) FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem)",
    "lineitem.supplier@>party.name": "SELECT count(DISTINCT s_name) FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem)",
    "labeled_document@>document.text": "SELECT count(DISTINCT text) FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)",
    "conversation$>turn@>text_item.text": "SELECT count(DISTINCT text) FROM conversations",
    "part.lineitem.supplier@>party.nation<$region": "SELECT count(DISTINCT n_regionkey) FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey",
    "purchase@>event.customer@>party.acctbal": "SELECT count(DISTINCT c_acctbal) FROM events JOIN customer ON user_id = c_custkey WHERE event_type = 'purchase'",
    "region$>nation.party<@supplier.lineitem.part": "SELECT count(DISTINCT l_partkey) FROM lineitem JOIN supplier ON l_suppkey = s_suppkey",
}
TARGET_COUNTS["urgent_open_order@>urgent_order@>orders.customer@>party.name"] = TARGET_COUNTS["urgent_open_order@>open_order@>orders.customer@>party.name"]


def curve(variants: dict[str, tuple[str, ...]], e_values=range(1, 6)) -> str:
    """Mean recall and precision for each variant and E."""
    parts = []
    for name, exclude in variants.items():
        for e in e_values:
            parts.append(f"""SELECT {e} AS e, '{name}' AS variant, q.query_id, u.n AS n_u, coalesce(s.n, 0) AS n_s, coalesce(b.n, 0) AS n_b
              FROM ({values([(x[0],) for x in SAMPLE_EXPRESSIONS])}) q(query_id)
              LEFT JOIN (SELECT query_id, count(*) AS n FROM ({values(INTENTS)}) u(query_id, path) GROUP BY 1) u USING (query_id)
              LEFT JOIN (SELECT query_id, count(*) AS n FROM ({complete(e, exclude=exclude)}) GROUP BY 1) s USING (query_id)
              LEFT JOIN (SELECT query_id, count(*) AS n FROM ({complete(e, exclude=exclude)}) JOIN ({values(INTENTS)}) u(query_id, path) USING (query_id, path) GROUP BY 1) b USING (query_id)""")
    union = " UNION ALL ".join(parts)
    return f"""SELECT e::INT AS e, variant, count(*) AS n_queries, round(avg(n_b / n_u), 6) AS recall,
      round(avg(CASE WHEN n_s > 0 THEN n_b / n_s END), 6) AS precision, sum(n_s)::BIGINT AS n_returned, sum((n_s = 0)::INT)::BIGINT AS n_empty
      FROM ({union}) GROUP BY 1, 2"""


LABEL_FOLD = f"""WITH RECURSIVE {con_cte()}, prim AS (SELECT unnest([1, 2, 3, 4, 5]) AS kind),
  w AS (SELECT ''::VARCHAR AS word, 0 AS n, 1 AS kind, 0 AS len, NULL::INT AS last
    UNION ALL SELECT CASE WHEN w.n = 0 THEN '' ELSE w.word || ',' END || e.kind, w.n + 1, c.c, w.len + {LENGTH_STEP}, e.kind
    FROM w, prim e JOIN con c ON c.b = e.kind WHERE c.a = w.kind AND w.n < 4)
  SELECT word, kind::INT AS kind, len::INT AS length FROM w"""

#: Kinds of what follows the proper prefixes of the consistent paths, and those of the next step alone; to go behind `walk_cte()`.
CONTINUATIONS = """cut AS (SELECT DISTINCT query_id, kinds[pos:] AS rest FROM (SELECT query_id, kinds, unnest(range(2, len(kinds) + 1)) AS pos FROM paths)),
  fold AS (SELECT query_id, rest, 1 AS kind, 0 AS pos FROM cut
    UNION ALL SELECT f.query_id, f.rest, con.c, f.pos + 1 FROM fold f JOIN con ON con.a = f.kind AND con.b = f.rest[f.pos + 1] WHERE f.pos < len(f.rest)),
  seen AS (SELECT DISTINCT query_id, kind AS follows FROM fold WHERE pos = len(rest))"""
NEXT_STEPS = "seen AS (SELECT DISTINCT query_id, kinds[pos] AS follows FROM (SELECT query_id, kinds, unnest(range(2, len(kinds) + 1)) AS pos FROM paths))"

NATION_EDGES = """nat AS (SELECT s_nationkey AS src, c_nationkey AS dst, count(*) AS n, sum((l_returnflag = 'R')::INT) AS returned
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
    WHERE s_nationkey <> c_nationkey GROUP BY 1, 2),
  kept AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY n DESC, dst) AS place, max(n) OVER () AS top FROM nat) WHERE place <= 3)"""


def relaxation(weight: str, theta: str, con: str, agg: str) -> str:
    return f"""WITH RECURSIVE {NATION_EDGES}, e AS (SELECT src, dst, {weight} AS w FROM kept),
    d AS (SELECT 0 AS k, n_nationkey AS source, n_nationkey AS node, {theta} AS label FROM nation
      UNION ALL
      SELECT k + 1, source, node, {agg}(label) FROM (
        SELECT d.k, d.source, e.dst AS node, {con} AS label FROM d JOIN e ON e.src = d.node
        UNION ALL SELECT k, source, node, label FROM d) WHERE k < 25 GROUP BY k, source, node)"""


LOG = values([(t, q) for t, q in LOG_EXPRESSIONS.items()])

#: The sample expressions that events ask for, with the number of requests.
ASKED = f"""SELECT query_id, count(*) AS n_requests FROM events
  JOIN ({values([(str(i), x[0]) for i, x in enumerate(SAMPLE_EXPRESSIONS)])}) m(digit, query_id) ON digit = regexp_extract(props, '{ASKED_DIGIT}', 1) GROUP BY 1"""


def asked(found: str) -> str:
    """The rows of a query by expression, for those that events ask for."""
    return f"SELECT f.*, n_requests FROM ({found}) f JOIN ({ASKED}) a USING (query_id)"


FKS = (
    ("nation", "n_regionkey", "region", "r_regionkey"), ("customer", "c_nationkey", "nation", "n_nationkey"), ("supplier", "s_nationkey", "nation", "n_nationkey"),
    ("orders", "o_custkey", "customer", "c_custkey"), ("lineitem", "l_orderkey", "orders", "o_orderkey"), ("lineitem", "l_partkey", "part", "p_partkey"),
    ("lineitem", "l_suppkey", "supplier", "s_suppkey"), ("events", "user_id", "customer", "c_custkey"), ("labels", "doc_id", "documents", "doc_id"),
    ("embeddings", "vec_id", "documents", "doc_id"), ("pages", "page_id", "documents", "doc_id"),
)

CLASS_SIZES = {
    "region": "region", "nation": "nation", "customer": "customer", "supplier": "supplier", "part": "part", "orders": "orders",
    "event": "events", "purchase": "events WHERE event_type = 'purchase'", "open_order": "orders WHERE o_orderstatus = 'O'",
    "urgent_order": "orders WHERE o_orderpriority = '1-URGENT'", "urgent_open_order": "orders WHERE o_orderstatus = 'O' AND o_orderpriority = '1-URGENT'",
    "document": "documents", "labeled_document": "documents WHERE doc_id IN (SELECT doc_id FROM labels)", "turn": "conversations",
    "conversation": "(SELECT DISTINCT conv_id FROM conversations)", "source": "(SELECT DISTINCT source FROM documents)",
}
