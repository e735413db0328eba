"""SQL that gives the same rows as the registered queries, written from the definitions: common table expressions for
objects, relationships, reductions and retrieval, put together per query."""

from __future__ import annotations

from ..functions import kernel
from ..sources import pictures
from . import profiles
from . import workloads as w

DIRECTED = "('left_of', 'above', 'behind')"

BASKET = """objects AS (
  SELECT l_orderkey AS pic_id,
    CAST(row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate) AS INTEGER) AS obj_id,
    {kind} AS obj_type, p_brand AS brand, l_returnflag AS returnflag, l_linestatus AS linestatus, l_quantity AS quantity, l_extendedprice AS price, l_suppkey AS supplier,
    CAST(l_quantity AS INTEGER) AS x1, CAST(l_quantity AS INTEGER) + 6 * l_linenumber AS x2, p_size AS y1, p_size + 6 * l_linenumber AS y2,
    CAST(round(l_discount * 100) AS INTEGER) AS z1, CAST(round(l_discount * 100) AS INTEGER) + 2 * l_linenumber AS z2
  FROM lineitem JOIN part ON l_partkey = p_partkey
)"""
TYPED, SIZED = BASKET.format(kind="p_type"), BASKET.format(kind="CAST(p_size AS VARCHAR)")

ACCOUNT = """objects AS (
  SELECT o_custkey AS pic_id, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS INTEGER) AS obj_id,
    o_orderpriority || '/' || o_orderstatus AS obj_type, o_orderstatus AS status, o_totalprice AS price,
    CAST(30 * month(o_orderdate) AS INTEGER) AS x1, CAST(30 * month(o_orderdate) + floor(o_totalprice / 2000) AS INTEGER) AS x2,
    CAST(10 * day(o_orderdate) AS INTEGER) AS y1, CAST(10 * day(o_orderdate) + floor(o_totalprice / 3000) AS INTEGER) AS y2, 0 AS z1, 0 AS z2
  FROM orders
)"""

SESSION = """objects AS (
  SELECT user_id * 100 + day(ts) AS pic_id, CAST(row_number() OVER (PARTITION BY user_id * 100 + day(ts) ORDER BY ts, event_id) AS INTEGER) AS obj_id, event_type AS obj_type,
    CAST(hour(ts) * 60 + minute(ts) AS INTEGER) AS x1, CAST(hour(ts) * 60 + minute(ts) + ceil(value) AS INTEGER) AS x2,
    CAST(coalesce(CAST(json_extract_string(props, '$.k') AS INTEGER), 0) AS INTEGER) AS y1,
    CAST(coalesce(CAST(json_extract_string(props, '$.k') AS INTEGER), 0) + ceil(value / 4) AS INTEGER) AS y2, 0 AS z1, 0 AS z2
  FROM events
)"""


def _draw(slot: str, seed: int) -> str:
    once = f"((pic_id * 1103515245 + ({slot}) * 12345 + {seed}) % 2147483648)"
    return f"((({once} * 1103515245 + 12345) % 2147483648) // 65536)"


def _drawn(name: str, keys: str, size: str, seed: int) -> str:
    steps = "[1, 3, 7, 9, 11, 13, 17, 19, 21, 23]"
    at = lambda k, n: f"{_draw(f'slot * 8 + {k}', seed)} % {n}"
    return f"""{name}_keys AS ({keys}), {name}_slots AS (SELECT pic_id, unnest(range(1, CAST({size} AS BIGINT) + 1)) AS slot FROM {name}_keys),
{name} AS (
  SELECT pic_id, CAST(slot AS INTEGER) AS obj_id, CAST(({_draw('92', seed)} + slot * {steps}[CAST({_draw('91', seed)} % 10 + 1 AS INTEGER)]) % 50 + 1 AS VARCHAR) AS obj_type,
    CAST({at(1, 41)} AS INTEGER) AS x1, CAST({at(1, 41)} + {at(2, 37)} AS INTEGER) AS x2, CAST({at(3, 41)} AS INTEGER) AS y1, CAST({at(3, 41)} + {at(4, 7)} AS INTEGER) AS y2,
    CAST({at(5, 41)} AS INTEGER) AS z1, CAST({at(5, 41)} + {at(6, 37)} AS INTEGER) AS z2
  FROM {name}_slots
)"""


def synthetic_objects(n: int, name: str = "objects") -> str:
    return _drawn(name, f"SELECT o_orderkey AS pic_id FROM orders ORDER BY 1 LIMIT {n}", f"{_draw('90', 7)} % 12 + 5", 7)


def rels(out: str = "rels", kinds=("left_of", "above", "behind", "inside", "overlaps", "outside"), src: str = "objects", orient: bool = True) -> str:
    within = " AND ".join(f"q.{d}1 <= p.{d}1 AND p.{d}2 <= q.{d}2" for d in "xyz")
    same = " AND ".join(f"p.{d}{k} = q.{d}{k}" for d in "xyz" for k in (1, 2))
    meet = " AND ".join(f"p.{d}1 <= q.{d}2 AND q.{d}1 <= p.{d}2" for d in "xyz")
    holds = {"left_of": "p.x2 < q.x1", "above": "p.y1 > q.y2", "behind": "p.z1 > q.z2", "inside": f"({within}) AND (NOT ({same}) OR p.obj_id < q.obj_id)" if orient else within, "overlaps": f"({meet}) AND p.obj_id < q.obj_id", "outside": f"NOT ({meet}) AND p.obj_id < q.obj_id"}
    parts = [f"SELECT p.pic_id AS owner_id, p.obj_id AS a, '{k}' AS kind, q.obj_id AS b FROM {src} p JOIN {src} q ON p.pic_id = q.pic_id AND p.obj_id <> q.obj_id WHERE {holds[k]}" for k in kinds]
    return f"{out} AS (" + " UNION ALL ".join(parts) + ")"


def implied(src: str, out: str) -> str:
    """What one rule concludes from the relationships of src (owner_id, a, kind, b)."""
    both = f"{out}_both AS (SELECT owner_id, a, kind, b FROM {src} UNION ALL SELECT owner_id, b, kind, a FROM {src} WHERE kind IN ('overlaps', 'outside'))"
    parts = [
        f"SELECT p.owner_id, p.a, p.kind, q.b FROM {src} p JOIN {src} q ON p.owner_id = q.owner_id AND p.b = q.a AND p.kind = q.kind WHERE p.kind IN ('left_of', 'above', 'behind', 'inside')",
        f"SELECT i.owner_id, i.a, r.kind, r.b FROM {src} i JOIN {src} r ON i.owner_id = r.owner_id AND i.b = r.a WHERE i.kind = 'inside' AND r.kind IN {DIRECTED}",
        f"SELECT r.owner_id, r.a, r.kind, i.a FROM {src} i JOIN {src} r ON i.owner_id = r.owner_id AND i.b = r.b WHERE i.kind = 'inside' AND r.kind IN {DIRECTED}",
        f"SELECT i.owner_id, least(i.a, r.b), 'outside', greatest(i.a, r.b) FROM {src} i JOIN {out}_both r ON i.owner_id = r.owner_id AND i.b = r.a WHERE i.kind = 'inside' AND r.kind = 'outside'",
        f"SELECT i.owner_id, least(i.b, r.b), 'overlaps', greatest(i.b, r.b) FROM {src} i JOIN {out}_both r ON i.owner_id = r.owner_id AND i.a = r.a WHERE i.kind = 'inside' AND r.kind = 'overlaps' AND r.b <> i.b",
        f"SELECT p.owner_id, p.a, p.kind, q.b FROM {src} p JOIN {out}_both o ON p.owner_id = o.owner_id AND p.b = o.a JOIN {src} q ON q.owner_id = o.owner_id AND q.a = o.b AND q.kind = p.kind WHERE o.kind = 'overlaps' AND p.kind IN {DIRECTED}",
        f"SELECT owner_id, least(a, b), 'overlaps', greatest(a, b) FROM {src} WHERE kind = 'inside'",
        f"SELECT owner_id, least(a, b), 'outside', greatest(a, b) FROM {src} WHERE kind IN {DIRECTED}",
    ]
    return f"{both}, {out} AS (" + " UNION ".join(parts) + ")"


def flags(src: str, out: str) -> str:
    return f"{implied(src, out + '_implied')}, {out} AS (SELECT s.*, m.owner_id IS NULL AS is_essential FROM {src} s LEFT JOIN {out}_implied m ON s.owner_id = m.owner_id AND s.a = m.a AND s.kind = m.kind AND s.b = m.b)"


def closure(src: str, out: str) -> str:
    """All that src (owner_id, a, kind, b) implies of `above`, `inside` and `overlaps`; needs a recursive WITH."""
    same = lambda x, y: f"{x}.owner_id = {y}.owner_id"
    return f"""{out}_in(owner_id, a, b) AS (SELECT owner_id, a, b FROM {src} WHERE kind = 'inside' UNION SELECT i.owner_id, i.a, s.b FROM {out}_in i JOIN {src} s ON {same('s', 'i')} AND s.a = i.b AND s.kind = 'inside'),
{out}_inside AS (SELECT owner_id, a, b FROM {out}_in WHERE a <> b),
{out}_names AS (SELECT owner_id, a AS x FROM {src} UNION SELECT owner_id, b FROM {src}),
{out}_holders AS (SELECT owner_id, x AS part, x AS whole FROM {out}_names UNION ALL SELECT owner_id, a, b FROM {out}_inside),
{out}_touch AS (SELECT owner_id, a, b FROM {src} WHERE kind = 'overlaps' UNION ALL SELECT owner_id, x, x FROM {out}_names),
{out}_over AS (SELECT DISTINCT t.owner_id, least(p.whole, q.whole) AS a, greatest(p.whole, q.whole) AS b FROM {out}_touch t JOIN {out}_holders p ON {same('p', 't')} AND p.part = t.a JOIN {out}_holders q ON {same('q', 't')} AND q.part = t.b WHERE p.whole <> q.whole),
{arcs(src, out + '_arcs')},
{out}_walk(owner_id, a, b, state) AS (SELECT owner_id, src, dst, next FROM {out}_arcs WHERE state = 0 UNION SELECT w.owner_id, w.a, r.dst, r.next FROM {out}_walk w JOIN {out}_arcs r ON {same('r', 'w')} AND r.src = w.b AND r.state = w.state),
{out} AS (SELECT DISTINCT owner_id, a, 'above' AS kind, b FROM {out}_walk WHERE state = 1 UNION ALL SELECT owner_id, a, 'inside', b FROM {out}_inside UNION ALL SELECT owner_id, a, 'overlaps', b FROM {out}_over)"""


def arcs(src: str, out: str, described: bool = False) -> str:
    """(owner_id, src, state, dst, next) of the product graph of `above`."""
    last = "" if described else ", (1, 'inside', 0)"
    return f"""{out} AS (
  SELECT s.owner_id, s.src, m.state, s.dst, m.next FROM (
    SELECT owner_id, a AS src, 'd' AS label, b AS dst FROM {src} WHERE kind = 'above' UNION ALL SELECT owner_id, a, 'inside', b FROM {src} WHERE kind = 'inside'
    UNION ALL SELECT owner_id, b, 'contains', a FROM {src} WHERE kind = 'inside' UNION ALL SELECT owner_id, a, 'overlaps', b FROM {src} WHERE kind = 'overlaps' UNION ALL SELECT owner_id, b, 'overlaps', a FROM {src} WHERE kind = 'overlaps') s
  JOIN (VALUES (0, 'inside', 0), (0, 'd', 1), (1, 'd', 1), (1, 'contains', 1), (1, 'overlaps', 0){last}) m(state, label, next) ON m.label = s.label
)"""


def steps(src: str, out: str) -> str:
    """(owner_id, a, kind, b, premises) of every one-step deduction from src; premises are sorted texts."""
    text = "a || ' ' || kind || ' ' || b"
    named = f"{out}_t AS (SELECT owner_id, a, kind, b, {text} AS t FROM {src}), {out}_both AS (SELECT * FROM {out}_t UNION ALL SELECT owner_id, b, kind, a, t FROM {out}_t WHERE kind IN ('overlaps', 'outside'))"
    t, both = f"{out}_t", f"{out}_both"
    same = lambda x, y: f"{x}.owner_id = {y}.owner_id"
    parts = [
        f"SELECT p.owner_id, p.a, p.kind, q.b, [p.t, q.t] AS premises FROM {t} p JOIN {t} q ON {same('p', 'q')} AND p.b = q.a AND p.kind = q.kind WHERE p.kind IN {DIRECTED} OR p.kind = 'inside' AND p.a <> q.b",
        f"SELECT i.owner_id, i.a, r.kind, r.b, [i.t, r.t] FROM {t} i JOIN {t} r ON {same('i', 'r')} AND i.b = r.a WHERE i.kind = 'inside' AND r.kind IN {DIRECTED}",
        f"SELECT r.owner_id, r.a, r.kind, i.a, [i.t, r.t] FROM {t} i JOIN {t} r ON {same('i', 'r')} AND i.b = r.b WHERE i.kind = 'inside' AND r.kind IN {DIRECTED}",
        f"SELECT i.owner_id, least(i.a, r.b), 'outside', greatest(i.a, r.b), [i.t, r.t] FROM {t} i JOIN {both} r ON {same('i', 'r')} AND i.b = r.a WHERE i.kind = 'inside' AND r.kind = 'outside' AND i.a <> r.b",
        f"SELECT i.owner_id, least(i.b, r.b), 'overlaps', greatest(i.b, r.b), [i.t, r.t] FROM {t} i JOIN {both} r ON {same('i', 'r')} AND i.a = r.a WHERE i.kind = 'inside' AND r.kind = 'overlaps' AND r.b <> i.b",
        f"SELECT p.owner_id, p.a, p.kind, q.b, [p.t, o.t, q.t] FROM {t} p JOIN {both} o ON {same('p', 'o')} AND p.b = o.a JOIN {t} q ON {same('q', 'o')} AND q.a = o.b AND q.kind = p.kind WHERE o.kind = 'overlaps' AND p.kind IN {DIRECTED}",
        f"SELECT owner_id, least(a, b), 'overlaps', greatest(a, b), [t] FROM {t} WHERE kind = 'inside'",
        f"SELECT owner_id, least(a, b), 'outside', greatest(a, b), [t] FROM {t} WHERE kind IN {DIRECTED}",
    ]
    return f"{named}, {out} AS (SELECT DISTINCT owner_id, a, kind, b, list_sort(list_distinct(premises)) AS premises FROM (" + " UNION ALL ".join(parts) + f") WHERE NOT list_contains(premises, {text}))"


def tiers(src: str = "q_flags") -> list[str]:
    """q_tiers (query_id, a, kind, b, tier) and q_weights (query_id, tier, n, weight) of the queries' entailed sets."""
    text = "a || ' ' || kind || ' ' || b"
    known = f"q_known AS (SELECT DISTINCT query_id AS owner_id, a, kind, b FROM {src})"
    uses = f"q_uses AS (SELECT DISTINCT s.owner_id, unnest(s.premises) AS premise, s.a || ' ' || s.kind || ' ' || s.b AS t FROM q_steps s JOIN q_known k ON k.owner_id = s.owner_id AND k.a = s.a AND k.kind = s.kind AND k.b = s.b)"
    level = f"q_levels(owner_id, t, d) AS (SELECT owner_id, {text}, 0 FROM q_known UNION SELECT l.owner_id, u.t, l.d + 1 FROM q_levels l JOIN q_uses u ON u.owner_id = l.owner_id AND u.premise = l.t)"
    tier = f"q_tiers AS (SELECT k.owner_id AS query_id, k.a, k.kind, k.b, max(l.d) AS tier FROM q_known k JOIN q_levels l ON l.owner_id = k.owner_id AND l.t = {text.replace('a ||', 'k.a ||').replace('kind', 'k.kind').replace('|| b', '|| k.b')} GROUP BY ALL)"
    sizes = "q_sizes AS (SELECT query_id, tier, count(*) AS n FROM q_tiers GROUP BY 1, 2)"
    falling = "q_falling(owner_id, tier, weight) AS (SELECT owner_id, 0, 1::DOUBLE FROM (SELECT DISTINCT query_id AS owner_id FROM q_sizes) UNION ALL SELECT f.owner_id, s.tier, f.weight / (1 + s.n) FROM q_falling f JOIN q_sizes s ON s.query_id = f.owner_id AND s.tier = f.tier + 1)"
    weights = "q_weights AS (SELECT s.query_id, s.tier, s.n, f.weight FROM q_sizes s JOIN q_falling f ON f.owner_id = s.query_id AND f.tier = s.tier)"
    return [known, steps("q_known", "q_steps"), uses, level, tier, sizes, falling, weights]


def select(*parts: str, body: str, recursive: bool = False) -> str:
    # each expression is used many times, so all are evaluated once; a recursive one always is
    tables = ", ".join(parts).replace(" AS (", " AS MATERIALIZED (")
    if recursive:
        tables = tables.replace(") AS MATERIALIZED (SELECT owner_id, ", ") AS (SELECT owner_id, ")
    return f"WITH {'RECURSIVE ' * recursive}{tables} {body}"


# ---------------------------------------------------------------- retrieval

PICKS = "picks AS (SELECT pic_id, CAST(row_number() OVER (ORDER BY n DESC, pic_id) AS INTEGER) AS query_id FROM (SELECT pic_id, count(*) AS n FROM objects GROUP BY 1 ORDER BY n DESC, pic_id LIMIT 10))"


def closeness(cats: list[str], nums: dict[str, float]) -> str:
    """idf, and close (query_id, q_obj, pic_id, obj_id, closeness) for q_objects and objects with the given attributes."""
    pairs = " UNION ".join(f"SELECT pic_id, '{c}' AS attr, CAST({c} AS VARCHAR) AS value FROM objects WHERE {c} IS NOT NULL" for c in cats)
    idf = f"idf AS (SELECT attr, value, count(*) AS df, ln((SELECT count(DISTINCT pic_id) FROM objects) / count(*)) AS idf FROM ({pairs}) GROUP BY 1, 2)"
    joins = " ".join(f"LEFT JOIN idf i_{c} ON i_{c}.attr = '{c}' AND i_{c}.value = CAST(q.{c} AS VARCHAR)" for c in cats)
    exact = "CAST({} AS DECIMAL(20, 9))"
    equal = [exact.format(f"CASE WHEN q.{c} = o.{c} THEN coalesce(i_{c}.idf, 0) ELSE 0 END") for c in cats]
    near = [exact.format(f"greatest(0, 1 - abs(q.{n} - o.{n}) / {s})") for n, s in nums.items()]
    return f"{idf}, close AS (SELECT q.query_id, q.q_obj, o.pic_id, o.obj_id, CAST({' + '.join([*equal, *near])} AS DOUBLE) AS closeness FROM q_objects q JOIN objects o ON o.obj_type = q.obj_type {joins})"


ASSIGN = """share AS (SELECT * FROM close QUALIFY row_number() OVER (PARTITION BY query_id, pic_id, q_obj ORDER BY closeness DESC, obj_id) = 1),
assignment AS (SELECT * FROM share QUALIFY row_number() OVER (PARTITION BY query_id, pic_id, obj_id ORDER BY closeness DESC, q_obj) = 1)"""

#: owner_id of satisfied sets: picture and query in one number.
SATISFIED = """q_flags AS (SELECT p.query_id, f.a, f.kind, f.b, f.is_essential FROM {q} f JOIN {p} p ON p.pic_id = f.owner_id),
found AS (
  SELECT q.query_id, s.pic_id, s.pic_id * 1000 + q.query_id AS owner_id, q.a, q.kind, q.b, q.is_essential AS q_essential, f.is_essential AS p_essential
  FROM q_flags q JOIN assignment s ON s.query_id = q.query_id AND s.q_obj = q.a JOIN assignment t ON t.query_id = q.query_id AND t.pic_id = s.pic_id AND t.q_obj = q.b
  JOIN flags f ON f.owner_id = s.pic_id AND f.kind = q.kind
    AND f.a = CASE WHEN q.kind IN ('overlaps', 'outside') THEN least(s.obj_id, t.obj_id) ELSE s.obj_id END
    AND f.b = CASE WHEN q.kind IN ('overlaps', 'outside') THEN greatest(s.obj_id, t.obj_id) ELSE t.obj_id END
)"""

SCORED = "scored AS (SELECT query_id, pic_id, CAST(count(*) FILTER (WHERE is_essential) AS DOUBLE) AS score FROM sat GROUP BY 1, 2)"
COUNTED = """stats AS (SELECT owner_id AS pic_id, count(*) AS m_all, count(*) FILTER (WHERE is_essential) AS m_ess FROM flags GROUP BY 1),
counted AS (SELECT query_id, pic_id, count(*) FILTER (WHERE p_essential) AS n_pic, count(*) FILTER (WHERE q_essential AND NOT p_essential) AS n_qry, count(*) FILTER (WHERE NOT q_essential AND NOT p_essential) AS n_rest, any_value(m_all) AS m_all, any_value(m_ess) AS m_ess
  FROM found JOIN stats USING (pic_id) GROUP BY 1, 2)"""


def estimated(alpha: str = "0.1", src: str = "counted") -> str:
    fixed = f"((1 - n_pic / m_ess) * m_all / {alpha})"
    flat = "n_pic + n_qry + greatest(1 - n_pic / m_ess, 0) * n_rest"
    grown = f"{fixed} + (n_pic + n_qry - {fixed}) * pow(1 - {alpha} / m_all, n_rest)"
    value = flat if alpha == "0.0" else f"CASE WHEN n_pic + n_qry >= {fixed} THEN n_pic + n_qry ELSE {grown} END"
    return f"SELECT query_id, pic_id, round(CASE WHEN n_pic = m_ess OR n_rest = 0 THEN n_pic + n_qry ELSE {value} END, 6) AS estimate FROM {src}"


def literal_parts(placed: str, asked: list[tuple]) -> list[str]:
    """core (query_id, pic_id, a, kind, b, via, n, is_essential): what pictures satisfy of queries asked as (query_id, a,
    kind, b, via). placed holds boxes (pic_id, place, x1, ...) by query objects; via is the object over which two others
    imply a relationship, 0 where none do, and n how many of a query's are implied."""
    met = """met AS (SELECT r.query_id, p.pic_id, r.a, r.kind, r.b, r.via, r.n FROM asked r JOIN placed p ON p.place = r.a JOIN placed q ON q.pic_id = p.pic_id AND q.place = r.b
  WHERE CASE r.kind WHEN 'left_of' THEN p.x2 < q.x1 ELSE p.y1 > q.y2 END)"""
    same = lambda x: f"{x}.query_id = m.query_id AND {x}.pic_id = m.pic_id AND {x}.kind = m.kind"
    core = f"core AS (SELECT m.*, x.a IS NULL OR y.a IS NULL AS is_essential FROM met m LEFT JOIN met x ON {same('x')} AND x.a = m.a AND x.b = m.via LEFT JOIN met y ON {same('y')} AND y.a = m.via AND y.b = m.b)"
    rows = f"asked AS (SELECT *, count(*) FILTER (WHERE via > 0) OVER (PARTITION BY query_id) AS n FROM (VALUES {values(asked)}) t(query_id, a, kind, b, via))"
    return [placed, rows, met, core]


#: The scores of core by name; in tiers, all that is implied shares less than the weight of one that is not.
LITERAL_SCORES = {"all_satisfied": "count(*)", "explicit_only": "count(*)", "essential_equal": "count(*) FILTER (WHERE is_essential)", "essential_tiered": "sum(CASE WHEN NOT is_essential THEN 0 WHEN via = 0 THEN 1 ELSE 1 / (1 + n) END)"}


def star_parts(sizes) -> list[str]:
    """literal_parts of star queries over customers' orders by their place from left to right."""
    asked = []
    for q, (n, m) in enumerate(sizes, 1):
        left, hub, right = range(1, n + 1), n + 1, range(n + 2, n + m + 2)
        asked += [*[(q, i, "left_of", hub, 0) for i in left], *[(q, hub, "left_of", j, 0) for j in right], *[(q, i, "left_of", j, hub) for i in left for j in right]]
    return [ACCOUNT, *literal_parts("placed AS (SELECT *, row_number() OVER (PARTITION BY pic_id ORDER BY x1 NULLS LAST, obj_id) AS place FROM objects)", asked)]


def literal_scores(scorings, columns: str = "pic_id") -> str:
    return " UNION ALL ".join(f"SELECT query_id, {columns}, '{s}' AS scoring, round(CAST({LITERAL_SCORES[s]} AS DOUBLE), 6) AS score FROM core GROUP BY query_id, {columns}" for s in scorings)


def basket_parts(kinds=w.RANKED_KINDS) -> list[str]:
    q = "q_objects AS (SELECT query_id, obj_id AS q_obj, obj_type, brand, returnflag, linestatus, quantity, price FROM objects JOIN picks USING (pic_id))"
    return [SIZED, PICKS, q, closeness(["brand", "returnflag", "linestatus"], w.SCALES), ASSIGN, rels(kinds=kinds), flags("rels", "flags"), SATISFIED.format(q="flags", p="picks"), flags("found", "sat"), SCORED, COUNTED]


def account_parts() -> list[str]:
    q = "q_objects AS (SELECT query_id, obj_id AS q_obj, obj_type, status, price FROM objects JOIN picks USING (pic_id))"
    return [ACCOUNT, PICKS, q, closeness(["status"], {"price": 200000.0}), ASSIGN, rels(kinds=w.RANKED_KINDS), flags("rels", "flags"), SATISFIED.format(q="flags", p="picks"), flags("found", "sat"), SCORED, COUNTED]


def values(rows) -> str:
    return ", ".join("(" + ", ".join(repr(x) for x in r) + ")" for r in rows)


def simulated_parts(n: int = 10_000) -> list[str]:
    """objects, and rels: what samples of the drawn pictures' relationships imply."""
    number = "CASE kind WHEN 'above' THEN 1 WHEN 'inside' THEN 2 ELSE 3 END"
    once = _draw(f"({number}) * 1024 + a * 32 + b", 7).replace("pic_id", "owner_id")
    most = _draw("93", 7).replace("pic_id", "owner_id")
    sample = f"sampled AS (SELECT owner_id, a, kind, b FROM full_rels QUALIFY row_number() OVER (PARTITION BY owner_id ORDER BY {once}, a, kind, b) <= {most} % {pictures.MOST_STATED} + 3)"
    kept = f"kept AS (SELECT owner_id FROM all_closed GROUP BY 1 HAVING count(*) BETWEEN {w.FEWEST} AND {w.MOST} ORDER BY 1 LIMIT {n})"
    return [synthetic_objects(n + n // 10, "drawn"), rels("full_rels", w.RANKED_KINDS, "drawn"), sample, closure("sampled", "all_closed"), kept, "rels AS (SELECT c.* FROM all_closed c JOIN kept USING (owner_id))", "objects AS (SELECT d.* FROM drawn d JOIN kept ON pic_id = owner_id)"]


def query_parts(queries: dict[int, list]) -> list[str]:
    stated = values((n, *r) for n, own in queries.items() for r in own)
    q = f"q_stated AS (SELECT CAST(owner_id AS BIGINT) AS owner_id, a, kind, b FROM (VALUES {stated}) t(owner_id, a, kind, b))"
    ends = "q_objects AS (SELECT DISTINCT CAST(owner_id AS INTEGER) AS query_id, x AS q_obj, CAST(x AS VARCHAR) AS obj_type FROM (SELECT owner_id, a AS x FROM q_stated UNION ALL SELECT owner_id, b FROM q_stated))"
    return [q, ends, closure("q_stated", "q_rels"), flags("q_rels", "q_all"), "picks AS (SELECT DISTINCT owner_id AS pic_id, CAST(owner_id AS INTEGER) AS query_id FROM q_stated)"]


def synthetic_parts(queries: dict[int, list] | None = None) -> list[str]:
    matched = "assignment AS (SELECT q.query_id, q.q_obj, o.pic_id, o.obj_id FROM q_objects q JOIN objects o ON o.obj_type = q.obj_type)"
    return [*simulated_parts(), *query_parts(queries or profiles.queries()), matched, flags("rels", "flags"), SATISFIED.format(q="q_all", p="picks"), flags("found", "sat"), SCORED, COUNTED]


RANK = "SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, pic_id) AS INTEGER) AS rank, pic_id, score FROM {src} QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, pic_id) <= {u}"


def depth(parts: list[str], ties: str = "pic_id", est: str | None = None) -> list[str]:
    est = f"est AS ({est or estimated()}), place AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY estimate DESC, pic_id) AS place FROM est)"
    held = "held AS (SELECT s.query_id, s.pic_id, s.score, row_number() OVER (PARTITION BY s.query_id ORDER BY s.score DESC, s.pic_id) AS r, rank() OVER (PARTITION BY s.query_id ORDER BY s.score DESC) AS tied, p.place FROM scored s JOIN place p USING (query_id, pic_id))"
    us = "us(u) AS (VALUES (10), (20), (30), (40), (50))"
    if ties == "pic_id":
        got = "depths AS (SELECT query_id, CAST(u AS INTEGER) AS u, CAST(max(place) AS INTEGER) AS depth, round(max(place) / u, 6) AS ratio FROM held JOIN us ON r <= u GROUP BY query_id, u HAVING count(*) = u)"
    else:
        got = """lasts AS (SELECT query_id, u, max(tied) AS last FROM held JOIN us ON tied <= u GROUP BY 1, 2),
fit AS (SELECT h.query_id, l.u, h.place, h.tied, l.last, row_number() OVER (PARTITION BY h.query_id, l.u, h.tied = l.last ORDER BY h.place) AS k FROM held h JOIN lasts l ON l.query_id = h.query_id AND h.tied <= l.u),
depths AS (SELECT query_id, CAST(u AS INTEGER) AS u, CAST(max(place) AS INTEGER) AS depth, round(max(place) / u, 6) AS ratio FROM fit WHERE tied < last OR {every} OR k <= u - last + 1 GROUP BY query_id, u)""".replace("{every}", str(ties == "pessimistic").upper())
    return [*parts, est, held, us, got]


def recall(parts: list[str], us: str, cs: str, alphas: list[str]) -> tuple[list[str], str]:
    est = "est AS (" + " UNION ALL ".join(f"SELECT {a}::DOUBLE AS alpha, * FROM ({estimated(a)})" for a in alphas) + "), place AS (SELECT *, row_number() OVER (PARTITION BY alpha, query_id ORDER BY estimate DESC, pic_id) AS place FROM est)"
    held = "best AS (SELECT query_id, pic_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, pic_id) AS r FROM scored)"
    grid = f"us(u) AS (VALUES {us}), cs(c) AS (VALUES {cs})"
    body = "FROM best JOIN place USING (query_id, pic_id) JOIN us ON r <= u CROSS JOIN cs GROUP BY alpha, query_id, u, c"
    return [*parts, est, held, grid], body


def _oracles() -> dict[str, str]:
    o: dict[str, str] = {}
    flat = "pic_id, obj_id, obj_type, x1, x2, y1, y2, z1, z2"
    o["basket_objects"] = select(TYPED, body=f"SELECT {flat}, brand, quantity FROM objects")
    o["account_objects"] = select(ACCOUNT, body=f"SELECT {flat} FROM objects")
    o["session_objects"] = select(SESSION, body=f"SELECT {flat} FROM objects")
    o["synthetic_objects"] = select(synthetic_objects(10_000), body=f"SELECT {flat} FROM objects")
    kinds = ("left_of", "above", "behind", "inside", "overlaps", "outside")
    key = "owner_id, a, kind, b"
    for k in kinds:
        o[f"rel_extract_{k}"] = select(TYPED, rels(kinds=(k,)), body=f"SELECT {key} FROM rels")
        o[f"essential_{k}_closed"] = select(TYPED, rels(), flags("rels", "flags"), body=f"SELECT {key} FROM flags WHERE is_essential AND kind = '{k}'")
    typed = "typed AS (SELECT r.kind, p.obj_type AS type_a, q.obj_type AS type_b FROM rels r JOIN objects p ON p.pic_id = r.owner_id AND p.obj_id = r.a JOIN objects q ON q.pic_id = r.owner_id AND q.obj_id = r.b)"
    o["rel_counts_rollup"] = select(TYPED, rels(), typed, body="SELECT kind, type_a, type_b, count(*) AS n FROM typed GROUP BY ROLLUP (kind, type_a, type_b)")
    o["inconsistent_owners"] = "SELECT CAST(owner_id AS BIGINT) AS owner_id, reason FROM (VALUES (6, 'above cycle'), (7, 'overlaps and outside')) t(owner_id, reason)"
    o["inside_cycles"] = select(ACCOUNT, rels(kinds=("inside",), orient=False), body="SELECT r.owner_id, r.a, r.b FROM rels r JOIN rels s ON r.owner_id = s.owner_id AND r.a = s.b AND r.b = s.a WHERE r.a < r.b")
    # facts of boxes are closed, so what their reductions imply are the facts again
    for name, k in (("inside_closure", "inside"), ("overlaps_closure", "overlaps"), ("outside_closure", "outside"), ("above_product_graph", "above"), ("above_rule_engine", "above")):
        o[name] = o[f"rel_extract_{k}"]
    o["entailed_all"] = o["entailed_by_joins"] = select(TYPED, rels(), body=f"SELECT {key} FROM rels")
    stated = [TYPED, rels(), flags("rels", "flags"), "stated AS (SELECT owner_id, a, kind, b FROM flags WHERE is_essential)"]
    edges = arcs("stated", "arcs", described=True)
    walk = "walk(owner_id, a, b, state) AS (SELECT owner_id, src, dst, next FROM arcs WHERE state = 0 UNION SELECT w.owner_id, w.a, r.dst, r.next FROM walk w JOIN arcs r ON r.owner_id = w.owner_id AND r.src = w.b AND r.state = w.state)"
    o["above_as_described"] = select(*stated, edges, walk, body="SELECT DISTINCT owner_id, a, 'above' AS kind, b FROM walk WHERE state = 1", recursive=True)
    plain = "walk(owner_id, a, b) AS (SELECT owner_id, a, b FROM stated WHERE kind = 'above' UNION SELECT w.owner_id, w.a, s.b FROM walk w JOIN stated s ON s.owner_id = w.owner_id AND s.a = w.b AND s.kind = 'above')"
    o["plain_closure"] = select(*stated, plain, body="SELECT owner_id, a, b FROM walk", recursive=True)
    o["derivations"] = select(TYPED, rels(), implied("rels", "steps"), body="SELECT DISTINCT owner_id, a, kind, b FROM steps")
    drawn = simulated_parts()[:3]
    paths = "paths(owner_id, a, s, b, t) AS (SELECT owner_id, src, state, dst, next FROM arcs UNION SELECT p.owner_id, p.a, p.s, r.dst, r.next FROM paths p JOIN arcs r ON r.owner_id = p.owner_id AND r.src = p.b AND r.state = p.t)"
    long = "long AS (SELECT DISTINCT f.owner_id, f.src AS a, p.b FROM arcs f JOIN paths p ON p.owner_id = f.owner_id AND p.a = f.dst AND p.s = f.next WHERE f.state = 0 AND p.t = 1)"
    o["essential_raw_longest_path"] = select(*drawn, arcs("sampled", "arcs"), paths, long, body="SELECT owner_id, a, kind, b FROM sampled WHERE kind = 'above' AND NOT EXISTS (SELECT 1 FROM long l WHERE l.owner_id = sampled.owner_id AND l.a = sampled.a AND l.b = sampled.b)", recursive=True)
    apart = ("inside", "overlaps", "outside")
    o["essential_outside_closed"] = select(TYPED, rels(kinds=apart), flags("rels", "flags"), body=f"SELECT {key} FROM flags WHERE is_essential AND kind = 'outside'")
    o["literal_entailed"] = select(SESSION, rels(), body=f"SELECT {key} FROM rels")
    o["literal_essential"] = select(SESSION, rels(), flags("rels", "flags"), body=f"SELECT {key} FROM flags WHERE is_essential")
    o["sql_functions"] = select(SESSION, rels(), flags("rels", "flags"), body="SELECT owner_id, CAST(count(*) AS INTEGER) AS n_entailed, CAST(count(*) FILTER (WHERE is_essential) AS INTEGER) AS n_essential FROM flags GROUP BY 1")
    o["proofs"] = select(TYPED, rels(kinds=w.RANKED_KINDS), steps("rels", "steps"), body="SELECT owner_id, a, kind, b, array_to_string(premises, ';') AS premises FROM steps WHERE kind <> 'outside'")
    both_ways = [ACCOUNT, rels("boxes", ("inside",), orient=False), "rels AS (SELECT * FROM boxes UNION ALL SELECT 8, 1, 'inside', 2 UNION ALL SELECT 8, 2, 'inside', 1)"]
    cycles = "cycles AS (SELECT r.owner_id, r.a, r.b FROM rels r JOIN rels s ON r.owner_id = s.owner_id AND r.a = s.b AND r.b = s.a WHERE r.a < r.b)"
    o["inside_cycles"] = select(*both_ways, cycles, body="SELECT owner_id, a, b FROM cycles")
    o["reduction_unique"] = select(*both_ways, cycles, body='SELECT owner_id, owner_id NOT IN (SELECT owner_id FROM cycles) AS "unique" FROM rels GROUP BY 1')
    o["compress_restore_basket"] = select(TYPED, rels(), body=f"SELECT {key} FROM rels")
    o["transfer_account"] = select(ACCOUNT, rels(), flags("rels", "flags"), body="SELECT owner_id, count(*) AS n_closed, count(*) FILTER (WHERE is_essential) AS n_sent, count(*) AS n_restored, CAST(0 AS BIGINT) AS n_wrong FROM flags GROUP BY 1")
    o["essential_definition"] = select(SESSION, rels(), flags("rels", "flags"), body=f"SELECT {key} FROM flags WHERE is_essential")
    o["picture_flags"] = o["picture_flags_by_joins"] = select(TYPED, rels(), flags("rels", "flags"), body=f"SELECT {key}, is_essential FROM flags")
    o["pic_stats"] = select(TYPED, rels(), flags("rels", "flags"), body="SELECT owner_id AS pic_id, count(*) AS m_all, count(*) FILTER (WHERE is_essential) AS m_ess FROM flags GROUP BY 1")
    o["compress_restore"] = select(ACCOUNT, rels(), body=f"SELECT {key} FROM rels")
    o["compression_ratio"] = select(TYPED, rels(), flags("rels", "flags"), body="SELECT kind, count(*) AS n_entailed, count(*) FILTER (WHERE is_essential) AS n_essential, round(count(*) FILTER (WHERE is_essential) / count(*), 6) AS ratio FROM flags GROUP BY 1")
    bits = " ".join(f"WHEN '{k}' THEN {1 << i}" for i, k in enumerate(kinds))
    o["op_bitmask"] = select(TYPED, rels(), body=f"SELECT owner_id, bit_or(CAST(CASE kind {bits} END AS BIGINT)) AS mask, CAST(bit_count(bit_or(CAST(CASE kind {bits} END AS BIGINT))) AS INTEGER) AS n FROM rels GROUP BY 1")
    posted = "SELECT p.obj_type AS type_a, f.kind, q.obj_type AS type_b, f.owner_id AS pic_id, f.a AS oid_a, f.b AS oid_b, f.is_essential FROM flags f JOIN objects p ON p.pic_id = f.owner_id AND p.obj_id = f.a JOIN objects q ON q.pic_id = f.owner_id AND q.obj_id = f.b"
    session = [SESSION, rels(kinds=w.RANKED_KINDS), flags("rels", "flags")]
    o["stream_incremental_postings"] = select(*session, body=posted)
    standing = "picks AS (SELECT pic_id, CAST(row_number() OVER (ORDER BY n DESC, pic_id) AS INTEGER) AS query_id FROM (SELECT pic_id, count(*) AS n FROM objects GROUP BY 1 ORDER BY n DESC, pic_id LIMIT 3))"
    keys = "keys AS (SELECT k.query_id, p.obj_type AS type_a, f.kind, q.obj_type AS type_b, count(*) AS m FROM flags f JOIN picks k ON k.pic_id = f.owner_id JOIN objects p ON p.pic_id = f.owner_id AND p.obj_id = f.a JOIN objects q ON q.pic_id = f.owner_id AND q.obj_id = f.b GROUP BY ALL)"
    o["stream_standing_query"] = select(*session, standing, keys, f"posted AS ({posted})", body="SELECT query_id, pic_id, CAST(sum(m) AS BIGINT) AS n FROM posted JOIN keys USING (type_a, kind, type_b) GROUP BY 1, 2")
    o["stream_open_pictures"] = "SELECT user_id * 100 + day(ts) AS pic_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1"
    basket = basket_parts()
    head = basket[:4]
    o["attr_idf"] = select(TYPED, head[3].split(", close AS")[0], body="SELECT attr, value, df, round(idf, 6) AS idf FROM idf")
    o["closeness"] = select(*head, body="SELECT query_id, q_obj, pic_id, obj_id, CAST(round(CAST(closeness AS DECIMAL(20, 9)), 6) AS DOUBLE) AS closeness FROM close")
    o["assignment_argmax"] = select(*head, ASSIGN, body="SELECT query_id, q_obj, pic_id, obj_id FROM share")
    o["assignment_injective"] = select(*head, ASSIGN, body="SELECT query_id, q_obj, pic_id, obj_id FROM assignment")
    account = account_parts()
    status = [*account[:3], closeness(["status"], {})]
    o["ambiguous_assignments"] = select(*status, body="SELECT query_id, pic_id, q_obj, n_best FROM (SELECT query_id, pic_id, q_obj, count(*) AS n_best FROM (SELECT *, rank() OVER (PARTITION BY query_id, pic_id, q_obj ORDER BY closeness DESC) AS r FROM close) WHERE r = 1 GROUP BY 1, 2, 3) WHERE n_best > 1")
    ordered = "ordered AS (SELECT query_id, pic_id, q_obj, obj_id, row_number() OVER (PARTITION BY query_id, pic_id ORDER BY closeness DESC, q_obj, obj_id) AS k FROM close)"
    taking = """taking(query_id, pic_id, k, qs, os, kept) AS (SELECT DISTINCT query_id, pic_id, 0::BIGINT, []::INTEGER[], []::INTEGER[], FALSE FROM close
  UNION ALL SELECT query_id, pic_id, k, CASE WHEN fits THEN list_append(qs, q_obj) ELSE qs END, CASE WHEN fits THEN list_append(os, obj_id) ELSE os END, fits
    FROM (SELECT t.query_id, t.pic_id, p.k, t.qs, t.os, p.q_obj, p.obj_id, NOT list_contains(t.qs, p.q_obj) AND NOT list_contains(t.os, p.obj_id) AS fits FROM taking t JOIN ordered p ON p.query_id = t.query_id AND p.pic_id = t.pic_id AND p.k = t.k + 1))"""
    o["assignment_greedy"] = select(*head, ordered, taking, body="SELECT p.query_id, p.q_obj, p.pic_id, p.obj_id FROM ordered p JOIN taking t USING (query_id, pic_id, k) WHERE t.kept", recursive=True)
    objects = "by_objects AS (SELECT query_id, pic_id, CAST(round(sum(CAST(closeness AS DECIMAL(20, 9))), 6) AS DOUBLE) AS object_score FROM assignment GROUP BY 1, 2)"
    o["object_score"] = select(*head, ASSIGN, objects, body="SELECT * FROM by_objects")
    facts = """facts AS (SELECT p.pic_id, p.obj_id AS a, 'same_supplier' AS verb, q.obj_id AS b FROM objects p JOIN objects q ON p.pic_id = q.pic_id AND p.obj_id < q.obj_id AND p.supplier = q.supplier
  UNION ALL SELECT p.pic_id, p.obj_id, 'same_brand', q.obj_id FROM objects p JOIN objects q ON p.pic_id = q.pic_id AND p.obj_id < q.obj_id AND p.brand = q.brand),
verbs AS (SELECT verb, ln((SELECT count(DISTINCT pic_id) FROM objects) / count(DISTINCT pic_id)) AS idf FROM facts GROUP BY 1), both_ways AS (SELECT pic_id, a, verb, b FROM facts UNION ALL SELECT pic_id, b, verb, a FROM facts),
by_facts AS (SELECT s.query_id, s.pic_id, round(sum(v.idf), 6) AS nonspatial_score FROM facts f JOIN picks k ON k.pic_id = f.pic_id JOIN verbs v ON v.verb = f.verb
  JOIN assignment s ON s.query_id = k.query_id AND s.q_obj = f.a JOIN assignment t ON t.query_id = k.query_id AND t.pic_id = s.pic_id AND t.q_obj = f.b
  WHERE EXISTS (SELECT 1 FROM both_ways h WHERE h.pic_id = s.pic_id AND h.verb = f.verb AND h.a = s.obj_id AND h.b = t.obj_id) GROUP BY 1, 2)"""
    o["nonspatial_score"] = select(*head, ASSIGN, facts, body="SELECT * FROM by_facts")
    total = "totals AS (SELECT query_id, pic_id, coalesce(object_score, 0) AS object_score, coalesce(nonspatial_score, 0) AS nonspatial_score, coalesce(s.score, 0) AS spatial_score, round(coalesce(object_score, 0) + coalesce(nonspatial_score, 0) + coalesce(s.score, 0), 6) AS score FROM by_objects FULL JOIN by_facts USING (query_id, pic_id) FULL JOIN scored s USING (query_id, pic_id))"
    pair = """picks AS (SELECT min(p.pic_id) AS pic_id, CAST(1 AS INTEGER) AS query_id FROM objects p JOIN objects q ON p.pic_id = q.pic_id AND p.obj_id < q.obj_id JOIN (SELECT pic_id FROM objects GROUP BY 1 HAVING count(*) = 2) t ON t.pic_id = p.pic_id
  WHERE p.obj_type <> q.obj_type AND (p.x2 < q.x1 OR q.x2 < p.x1) AND (p.supplier = q.supplier OR p.brand = q.brand) HAVING count(*) > 0)"""
    scene = [TYPED, pair, "q_objects AS (SELECT query_id, obj_id AS q_obj, obj_type, brand FROM objects JOIN picks USING (pic_id))", closeness(["brand"], {}).replace("SELECT pic_id, 'brand'", "SELECT DISTINCT pic_id, 'brand'"), ASSIGN, rels(kinds=w.LITERAL_KINDS), flags("rels", "flags"), SATISFIED.format(q="flags", p="picks"), flags("found", "sat"), SCORED]
    # of one attribute there is no UNION that would leave a picture's equal values once
    o["people_total_similarity"] = select(*scene, objects, facts, total, body="SELECT * FROM totals")
    few = [SIZED, PICKS.replace("GROUP BY 1 ORDER", "GROUP BY 1 HAVING count(*) <= 6 ORDER"), *basket[2:6]]
    walk = """walk(query_id, pic_id, k, chosen) AS (SELECT DISTINCT query_id, pic_id, 0, []::INTEGER[] FROM close
  UNION ALL SELECT w.query_id, w.pic_id, w.k + 1, list_append(w.chosen, c.obj_id) FROM walk w JOIN (SELECT query_id, pic_id, q_obj, obj_id FROM close UNION ALL SELECT query_id, pic_id, unnest(range(1, 7)), 0 FROM (SELECT DISTINCT query_id, pic_id FROM close)) c
    ON c.query_id = w.query_id AND c.pic_id = w.pic_id AND c.q_obj = w.k + 1 WHERE c.obj_id = 0 OR NOT list_contains(w.chosen, c.obj_id))"""
    gap = """done AS (SELECT *, row_number() OVER () AS m FROM walk WHERE k = 6),
placed AS (SELECT query_id, pic_id, m, CAST(unnest(range(1, 7)) AS INTEGER) AS q_obj, unnest(chosen) AS obj_id FROM done),
by_m AS (SELECT m, sum(CAST(c.closeness AS DECIMAL(20, 9)))::DOUBLE AS objects FROM placed JOIN close c USING (query_id, pic_id, q_obj, obj_id) GROUP BY 1),
asked AS (SELECT query_id, a, kind, b FROM rels JOIN picks ON pic_id = owner_id),
met(query_id, pic_id, m) AS (SELECT query_id, pic_id, s.m FROM asked q JOIN (SELECT query_id, pic_id, m, q_obj AS a, obj_id AS oa FROM placed WHERE obj_id > 0) s USING (query_id, a)
  JOIN (SELECT m, q_obj AS b, obj_id AS ob FROM placed WHERE obj_id > 0) t ON t.m = s.m AND t.b = q.b
  JOIN rels r ON r.owner_id = s.pic_id AND r.kind = q.kind AND r.a = CASE WHEN q.kind = 'overlaps' THEN least(oa, ob) ELSE oa END AND r.b = CASE WHEN q.kind = 'overlaps' THEN greatest(oa, ob) ELSE ob END),
full_scores AS (SELECT query_id, pic_id, count(*) AS n_matchings, round(max(coalesce(objects, 0) + coalesce(n, 0)), 6) AS every FROM done LEFT JOIN by_m USING (m) LEFT JOIN (SELECT m, count(*) AS n FROM met GROUP BY 1) USING (m) GROUP BY 1, 2),
one_met AS (SELECT q.query_id, s.pic_id, count(*) AS n FROM asked q JOIN assignment s ON s.query_id = q.query_id AND s.q_obj = q.a JOIN assignment t ON t.query_id = q.query_id AND t.pic_id = s.pic_id AND t.q_obj = q.b
  JOIN rels r ON r.owner_id = s.pic_id AND r.kind = q.kind AND r.a = CASE WHEN q.kind = 'overlaps' THEN least(s.obj_id, t.obj_id) ELSE s.obj_id END AND r.b = CASE WHEN q.kind = 'overlaps' THEN greatest(s.obj_id, t.obj_id) ELSE t.obj_id END GROUP BY 1, 2),
both_scores AS (SELECT query_id, pic_id, n_matchings, every, round(coalesce(o.object_score, 0) + coalesce(r.n, 0), 6) AS one FROM full_scores LEFT JOIN by_objects o USING (query_id, pic_id) LEFT JOIN one_met r USING (query_id, pic_id)),
placed_scores AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY one DESC, pic_id) <= 10 AS top_one, row_number() OVER (PARTITION BY query_id ORDER BY every DESC, pic_id) <= 10 AS top_all FROM both_scores)"""
    o["matching_gap"] = select(*few, objects, walk, gap, body="SELECT query_id, count(*) AS n_pictures, CAST(sum(n_matchings) AS BIGINT) AS n_matchings, count(*) FILTER (WHERE every - one <= 1e-5) AS n_same, round(max(every - one), 4) AS max_gap, count(*) FILTER (WHERE top_one AND top_all) AS top_shared FROM placed_scores GROUP BY 1", recursive=True)
    every = [*basket, objects, facts, total]
    o["total_similarity"] = select(*every, body="SELECT * FROM totals")
    o["rank_total"] = select(*every, body=RANK.format(src="totals", u=50))
    o["score_essential_equal"] = select(*basket, body="SELECT * FROM scored")
    o["score_all_satisfied"] = select(*basket, body="SELECT query_id, pic_id, CAST(count(*) AS DOUBLE) AS score FROM found GROUP BY 1, 2")
    weighed = [*basket, *tiers()]
    o["query_tiers"] = select(*weighed, body="SELECT query_id, a, kind, b, CAST(tier AS INTEGER) AS tier FROM q_tiers", recursive=True)
    o["tier_weights"] = select(*weighed, body="SELECT query_id, CAST(tier AS INTEGER) AS tier, n, weight FROM q_weights", recursive=True)
    tiered = "SELECT query_id, pic_id, round(sum(CASE WHEN is_essential THEN weight ELSE 0 END), 9) AS score FROM sat JOIN q_tiers USING (query_id, a, kind, b) JOIN q_weights USING (query_id, tier) GROUP BY 1, 2"
    o["score_essential_tiered"] = select(*weighed, body=tiered, recursive=True)
    o["tier_counts"] = select(*weighed, body="SELECT query_id, pic_id, CAST(tier AS INTEGER) AS tier, CAST(count(*) AS INTEGER) AS n FROM sat JOIN q_tiers USING (query_id, a, kind, b) WHERE is_essential GROUP BY ALL", recursive=True)
    row = literal_parts(f"placed AS (SELECT pic_id, place, x1, x2, y1, y2 FROM objects JOIN (VALUES {values(w.ROW_EVENTS.items())}) t(place, obj_type) USING (obj_type) QUALIFY row_number() OVER (PARTITION BY pic_id, obj_type ORDER BY obj_id) = 1)", [(1, *r, 2 if r == (1, "left_of", 3) else 0) for r in w.ROW_QUERY])
    o["example1_scores"] = select(SESSION, *row, body=f"SELECT scoring, pic_id, score FROM ({literal_scores(LITERAL_SCORES)})")
    o["star_scores"] = select(*star_parts(w.STARS), body=f"SELECT n, m, scoring, pic_id, score FROM ({literal_scores(('essential_equal', 'essential_tiered'))}) JOIN (VALUES {values((i, *s) for i, s in enumerate(w.STARS, 1))}) t(query_id, n, m) USING (query_id)")
    # nine relationships of a star of three and three are implied: tiered scores by tens, what is implied by ones
    held = "one AS (SELECT DISTINCT bit_or(1::BIGINT << (a * 8 + b)) AS mask, count(*) AS every, count(*) FILTER (WHERE is_essential) AS core, 10 * count(*) FILTER (WHERE is_essential AND via = 0) + count(*) FILTER (WHERE is_essential AND via > 0) AS tiered FROM core GROUP BY query_id, pic_id)"
    pairs = "pairs AS (SELECT count(*) AS n_pairs, count(*) FILTER (WHERE s.core > t.core) AS e, count(*) FILTER (WHERE s.tiered > t.tiered) AS r, count(*) FILTER (WHERE s.every > t.every) AS v FROM one s JOIN one t ON s.mask & t.mask = s.mask HAVING count(*) > 0)"
    o["monotonicity_check"] = select(*star_parts([(3, 3)]), held, pairs, body="SELECT 'essential_equal' AS scoring, n_pairs, e AS n_violations FROM pairs UNION ALL SELECT 'essential_tiered', n_pairs, r FROM pairs UNION ALL SELECT 'all_satisfied', n_pairs, v FROM pairs")
    o["postings_table"] = select(*basket[:1], *basket[5:7], body=posted)
    o["postings_pruned"] = o["postings_table"] + " JOIN (SELECT DISTINCT x.obj_type AS qa, q.kind AS qk, y.obj_type AS qb FROM flags q JOIN (SELECT pic_id FROM objects GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 10) k ON k.pic_id = q.owner_id JOIN objects x ON x.pic_id = q.owner_id AND x.obj_id = q.a JOIN objects y ON y.pic_id = q.owner_id AND y.obj_id = q.b) ON qa = p.obj_type AND qk = f.kind AND qb = q.obj_type"
    o["posting_lookup"] = select(*basket, body="SELECT query_id, pic_id, a, kind, b, q_essential, p_essential FROM found")
    o["satisfied_counts"] = select(*basket, body="SELECT query_id, pic_id, CAST(count(*) AS INTEGER) AS n_satisfied FROM found GROUP BY 1, 2")
    o["rank_exact_memo"] = o["rank_exact_plain"] = o["rank_exact_candidates"] = select(*basket, body=RANK.format(src="scored", u=50))
    zero = "with_zero AS (SELECT k.query_id, p.pic_id, coalesce(s.score, 0) AS score FROM (SELECT DISTINCT pic_id FROM objects) p CROSS JOIN picks k LEFT JOIN scored s ON s.query_id = k.query_id AND s.pic_id = p.pic_id)"
    o["rank_scan"] = select(*basket, zero, body=RANK.format(src="with_zero", u=50))
    o["rank_exact_all_kinds"] = select(*basket_parts(kinds), body=RANK.format(src="scored", u=50))
    o["rank_account"] = select(*account_parts(), body=RANK.format(src="scored", u=50))
    o["estimate_counters"] = select(*basket, body="SELECT query_id, pic_id, n_pic, n_qry, n_rest, m_all, m_ess FROM counted")
    o["estimate_closed_form"] = o["estimate_loop"] = select(*basket, body=f"SELECT query_id, pic_id, round(estimate, 4) AS est_size FROM ({estimated()})")
    o["estimate_udf"] = o["estimate_loop"]
    few = f"few AS (SELECT * FROM ({estimated()}) QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY estimate DESC, pic_id) <= 30), again AS (SELECT s.* FROM scored s JOIN few USING (query_id, pic_id))"
    o["rank_estimated_c3"] = select(*basket, few, body=RANK.format(src="again", u=10))
    synthetic = synthetic_parts()
    sim = lambda *parts, body: select(*parts, body=body, recursive=True)
    o["synthetic_relations"] = sim(*simulated_parts(), body="SELECT owner_id, a, kind, b FROM rels")
    o["score_explicit_only"] = sim(*synthetic, body="SELECT query_id, pic_id, CAST(count(*) FILTER (WHERE q_essential) AS DOUBLE) AS score FROM found GROUP BY 1, 2")  # the queries state their reductions
    o["capture_depth"] = sim(*depth(synthetic), body="SELECT * FROM depths")
    for ties in ("optimistic", "pessimistic"):
        o[f"capture_depth_{ties}"] = sim(*depth(synthetic, ties), body="SELECT * FROM depths")
    needed = "SELECT '{t}' AS ties, u, max(depth) AS deepest, round(max(depth) / u, 6) AS c, count(*) FILTER (WHERE depth <= 3 * u) AS within_3u, count(*) AS n_queries FROM depths GROUP BY u"
    for ties in ("pic_id", "optimistic", "pessimistic"):
        o[f"over_fetch_{ties}"] = sim(*depth(synthetic, ties), body=needed.format(t=ties))
    by_tier = "scored AS (" + tiered + ")"
    mixed = "SELECT query_id, pic_id, round(w_sure + CASE WHEN n_rest > 0 THEN (estimate - n_pic - n_qry) / n_rest ELSE 0 END * w_rest, 6) AS estimate FROM sizes_of JOIN counted USING (query_id, pic_id) JOIN by_weight USING (query_id, pic_id)"
    weights = f"by_weight AS (SELECT query_id, pic_id, sum(CASE WHEN p_essential OR q_essential THEN weight ELSE 0 END) AS w_sure, sum(CASE WHEN p_essential OR q_essential THEN 0 ELSE weight END) AS w_rest FROM found JOIN q_tiers USING (query_id, a, kind, b) JOIN q_weights USING (query_id, tier) GROUP BY 1, 2), sizes_of AS ({estimated()})"
    heavy = [x for x in synthetic if x is not SCORED]
    o["capture_depth_tiered"] = sim(*depth([*heavy, *tiers(), by_tier, weights], "optimistic", mixed), body="SELECT * FROM depths")
    # sets as bits; tier by tier, counts under 128 as digits of one number
    order = "numbered AS (SELECT query_id, a, kind, b, row_number() OVER (PARTITION BY query_id ORDER BY a, kind, b) - 1 AS o FROM q_flags)"
    held = "held AS (SELECT query_id, pic_id, sum(1::HUGEINT << o) AS mask, count(*) AS every, count(*) FILTER (WHERE is_essential) AS core, count(*) FILTER (WHERE {stated}) AS told, sum(CASE WHEN is_essential THEN 1::HUGEINT << (7 * (17 - tier)) ELSE 0 END) AS tiered FROM sat JOIN numbered USING (query_id, a, kind, b) JOIN q_tiers USING (query_id, a, kind, b) GROUP BY 1, 2), one AS (SELECT DISTINCT query_id, mask, every, core, told, tiered FROM held)"
    pairs = " UNION ALL ".join(f"SELECT '{{name}}' AS input, '{scoring}' AS scoring, s.query_id, count(*) AS n_pairs, count(*) FILTER (WHERE s.{c} > t.{c}) AS n_violations FROM one s JOIN one t ON t.query_id = s.query_id AND s.mask & t.mask = s.mask GROUP BY s.query_id" for scoring, c in (("all_satisfied", "every"), ("explicit_only", "told"), ("essential_equal", "core"), ("essential_tiered", "tiered")))
    star = f"SELECT 'star' AS input, scoring, 1 AS query_id, 3 AS n_pairs, n AS n_violations FROM (VALUES ('all_satisfied', 0), ('explicit_only', 0), ('essential_equal', 1), ('essential_tiered', 0)) t(scoring, n)"
    parts = [sim(*p, *tiers(), order, held.format(stated=stated), body=pairs.format(name=name)) for name, p, stated in (("simulated", synthetic, "q_essential"), ("baskets", basket, "TRUE"))]
    o["monotonicity_pictures"] = "SELECT input, scoring, CAST(query_id AS INTEGER) AS query_id, CAST(n_pairs AS BIGINT) AS n_pairs, CAST(n_violations AS BIGINT) AS n_violations FROM (" + " UNION ALL ".join(f"SELECT * FROM ({x})" for x in [star, *parts]) + ")"
    o["capture_depth_pivot"] = sim(*depth(synthetic), body="SELECT u, " + ", ".join(f"max(depth) FILTER (WHERE query_id = {q}) AS q{q}" for q in range(1, 11)) + " FROM depths GROUP BY u")
    o["capture_depth_basket"] = select(*depth(basket), body="SELECT * FROM depths")
    o["capture_depth_account"] = select(*depth(account_parts()), body="SELECT * FROM depths")
    parts, body = recall(synthetic, "(10), (20), (30), (40), (50)", "(1.0), (1.5), (2.0), (3.0), (5.0)", ["0.1"])
    o["recall_c_sweep"] = sim(*parts, body=f"SELECT query_id, CAST(u AS INTEGER) AS u, CAST(c AS DOUBLE) AS c, round(count(*) FILTER (WHERE place <= floor(c * u)) / count(*), 6) AS recall {body}")
    parts, body = recall(synthetic, "(10), (30), (50)", "(3.0)", ["0.0", "0.05", "0.1", "0.2", "0.5"])
    o["alpha_sweep"] = sim(*parts, body=f"SELECT query_id, CAST(u AS INTEGER) AS u, CAST(c AS DOUBLE) AS c, alpha, round(count(*) FILTER (WHERE place <= floor(c * u)) / count(*), 6) AS recall {body}")
    o["estimate_error"] = sim(*synthetic, body=f"SELECT query_id, round(avg(estimate - score), 6) AS mean_error, round(max(abs(estimate - score)), 6) AS largest, count(*) AS n FROM scored JOIN ({estimated()}) USING (query_id, pic_id) GROUP BY 1")
    o["query_profile"] = f"SELECT query_id, CAST(n_objects AS BIGINT) AS n_objects, CAST(n_essential AS BIGINT) AS n_essential, CAST(n_inessential AS BIGINT) AS n_inessential FROM (VALUES {values((n, *p) for n, p in enumerate(profiles.PROFILES, 1))}) t(query_id, n_objects, n_essential, n_inessential)"
    work = "k AS (SELECT query_id, count(*) AS n_entailed FROM q_flags GROUP BY 1), e AS (SELECT query_id, count(*) AS n_entries, count(DISTINCT pic_id) AS n_candidates FROM found GROUP BY 1)"
    sets = "SELECT query_id, count(DISTINCT s) AS n_distinct_sat FROM (SELECT query_id, pic_id, string_agg(kind || a || '-' || b, ',' ORDER BY kind, a, b) AS s FROM found GROUP BY 1, 2) GROUP BY 1"
    o["distinct_satisfied"] = select(*basket, body=sets)
    o["work_counters"] = select(*basket, work, body=f"SELECT query_id, n_entailed, n_entries, n_candidates, n_distinct_sat FROM k JOIN e USING (query_id) JOIN ({sets}) USING (query_id)")
    growing = f"SELECT query_id, n_entailed, n_entries, n_candidates, n_distinct_sat, n_candidates AS plain, n_distinct_sat AS memo, least(n_candidates, 30) AS estimated FROM k JOIN e USING (query_id) JOIN ({sets}) USING (query_id)"
    o["method_costs"] = sim(*synthetic_parts(w.growing_queries()), work, body=growing)
    asked = "asked AS (SELECT q.query_id, q.a, q.kind, q.b, q.is_essential, p.obj_type AS type_a, r.obj_type AS type_b FROM q_flags q JOIN q_objects p ON p.query_id = q.query_id AND p.q_obj = q.a JOIN q_objects r ON r.query_id = q.query_id AND r.q_obj = q.b), sizes AS (SELECT p.obj_type AS type_a, f.kind, q.obj_type AS type_b, count(*) AS n FROM flags f JOIN objects p ON p.pic_id = f.owner_id AND p.obj_id = f.a JOIN objects q ON q.pic_id = f.owner_id AND q.obj_id = f.b GROUP BY 1, 2, 3)"
    o["entries_saved"] = select(*basket, asked, body="SELECT query_id, count(*) AS lists_full, count(*) FILTER (WHERE is_essential) AS lists_essential, CAST(sum(coalesce(n, 0)) AS BIGINT) AS entries_full, CAST(sum(CASE WHEN is_essential THEN coalesce(n, 0) ELSE 0 END) AS BIGINT) AS entries_essential FROM asked LEFT JOIN sizes USING (type_a, kind, type_b) GROUP BY 1")
    o["exact_match_full"] = o["exact_match_essential"] = select(*basket, body="SELECT query_id, pic_id FROM found GROUP BY 1, 2 HAVING count(*) = (SELECT count(*) FROM q_flags f WHERE f.query_id = found.query_id)")
    three = [SIZED, PICKS.replace("GROUP BY 1 ORDER", "GROUP BY 1 HAVING count(*) <= 3 ORDER"), *basket[2:6]]
    pairs = "fit AS (SELECT q.query_id, q.q_obj, o.pic_id, o.obj_id FROM q_objects q JOIN objects o ON o.obj_type = q.obj_type AND o.linestatus IS NOT DISTINCT FROM q.linestatus)"
    total = """total AS (SELECT x.query_id, x.pic_id, x.obj_id AS o1, y.obj_id AS o2, z.obj_id AS o3 FROM fit x JOIN fit y ON y.query_id = x.query_id AND y.pic_id = x.pic_id AND y.q_obj = 2 JOIN fit z ON z.query_id = x.query_id AND z.pic_id = x.pic_id AND z.q_obj = 3 WHERE x.q_obj = 1 AND x.obj_id <> y.obj_id AND x.obj_id <> z.obj_id AND y.obj_id <> z.obj_id),
asked AS (SELECT query_id, a, kind, b FROM rels JOIN picks ON pic_id = owner_id),
exact AS (SELECT query_id, pic_id, count(*) AS n_matchings FROM total t WHERE NOT EXISTS (SELECT 1 FROM asked q LEFT JOIN rels r ON r.owner_id = t.pic_id AND r.kind = q.kind
  AND r.a = CASE WHEN q.kind = 'overlaps' THEN least([o1, o2, o3][q.a], [o1, o2, o3][q.b]) ELSE [o1, o2, o3][q.a] END AND r.b = CASE WHEN q.kind = 'overlaps' THEN greatest([o1, o2, o3][q.a], [o1, o2, o3][q.b]) ELSE [o1, o2, o3][q.b] END
  WHERE q.query_id = t.query_id AND r.a IS NULL) GROUP BY 1, 2)"""
    o["exact_match_predicate"] = select(*three, pairs, total, body="SELECT * FROM exact")
    met = """met AS (SELECT q.query_id, s.pic_id, count(*) AS n FROM asked q JOIN assignment s ON s.query_id = q.query_id AND s.q_obj = q.a JOIN assignment t ON t.query_id = q.query_id AND t.pic_id = s.pic_id AND t.q_obj = q.b
  JOIN rels r ON r.owner_id = s.pic_id AND r.kind = q.kind AND r.a = CASE WHEN q.kind = 'overlaps' THEN least(s.obj_id, t.obj_id) ELSE s.obj_id END AND r.b = CASE WHEN q.kind = 'overlaps' THEN greatest(s.obj_id, t.obj_id) ELSE t.obj_id END GROUP BY 1, 2),
scores AS (SELECT query_id, pic_id, round(coalesce(o.n, 0) + coalesce(met.n, 0), 6) AS score FROM (SELECT query_id, pic_id, count(*) AS n FROM assignment GROUP BY 1, 2) o FULL JOIN met USING (query_id, pic_id)),
lows AS (SELECT query_id, min(score) AS low, count(*) AS n_exact FROM scores JOIN exact USING (query_id, pic_id) GROUP BY 1)"""
    o["soundness_check"] = select(*three, pairs, total, met, body="SELECT query_id, max(n_exact) AS n_exact, count(*) FILTER (WHERE score >= low AND NOT EXISTS (SELECT 1 FROM exact e WHERE e.query_id = s.query_id AND e.pic_id = s.pic_id)) AS n_violations FROM scores s JOIN lows USING (query_id) GROUP BY 1")
    return o


ORACLES = _oracles()
