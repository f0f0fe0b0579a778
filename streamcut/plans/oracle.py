"""DuckDB twins: graphs, orders and stream folds as plain or recursive SQL."""

from __future__ import annotations

_PAIR = "SELECT DISTINCT {a} * 2 AS src, {b} * 2 + 1 AS dst FROM {t}"
_SALES = "(SELECT l.l_partkey, l.l_suppkey, o.o_custkey FROM lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey)"
_LINKS = "(SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)"
_HOSTS = "(SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS host FROM pages)"

GRAPH = {
    "part_lattice": """
        SELECT p.p_partkey AS src, q.p_partkey AS dst FROM part p JOIN part q
        ON q.p_partkey = p.p_partkey + 50 OR (p.p_partkey % 50 < 49 AND q.p_partkey IN (p.p_partkey + 1, p.p_partkey + 51))""",
    "event_mesh": """
        SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (
          SELECT event_id AS a, lead(event_id) OVER (ORDER BY ts, event_id) AS b FROM events
          UNION SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) FROM events) WHERE b IS NOT NULL""",
    "part_copurchase": """
        SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b
        ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey""",
    "cust_supp": _PAIR.format(a="o_custkey", b="l_suppkey", t=_SALES),
    "cust_part": _PAIR.format(a="o_custkey", b="l_partkey", t=_SALES),
    "part_supp": _PAIR.format(a="l_partkey", b="l_suppkey", t="lineitem"),
    "order_part": _PAIR.format(a="l_orderkey", b="l_partkey", t="lineitem"),
    "user_follow": """
        SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (
          SELECT user_id AS a, lead(user_id) OVER (ORDER BY ts, event_id) AS b FROM events) WHERE b IS NOT NULL AND a <> b""",
    "page_links": f"""
        SELECT page_id * 2 AS src, h * 2 + 1 AS dst FROM {_LINKS} JOIN
        (SELECT href, row_number() OVER (ORDER BY href) - 1 AS h FROM (SELECT DISTINCT href FROM {_LINKS})) USING (href)""",
    "page_hosts": f"""
        SELECT page_id * 2 AS src, h * 2 + 1 AS dst FROM {_HOSTS} JOIN
        (SELECT host, row_number() OVER (ORDER BY host) - 1 AS h FROM (SELECT DISTINCT host FROM {_HOSTS})) USING (host)""",
    "doc_shared_lines": """
        SELECT DISTINCT a.doc_id AS src, b.doc_id AS dst FROM
        (WITH l AS (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents)
         SELECT * FROM (SELECT *, count(*) OVER (PARTITION BY line) AS m FROM l WHERE length(trim(line)) > 0) WHERE m BETWEEN 2 AND 20) a
        JOIN (WITH l AS (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) SELECT * FROM l) b
        ON a.line = b.line AND a.doc_id < b.doc_id""",
    "geo_tree": """
        SELECT o_orderkey * 4 AS src, o_custkey * 4 + 1 AS dst FROM orders
        UNION ALL SELECT c_custkey * 4 + 1, c_nationkey::BIGINT * 4 + 2 FROM customer
        UNION ALL SELECT n_nationkey::BIGINT * 4 + 2, n_regionkey::BIGINT * 4 + 3 FROM nation""",
    "turn_paths": """
        SELECT conv_id * 1000 + turn AS src, conv_id * 1000 + nxt AS dst FROM
        (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL""",
    "order_lines": """
        SELECT DISTINCT l_orderkey * 2 AS src,
          (l_orderkey * 100000000 + l_linenumber * 1000000 + l_partkey) * 2 + 1 AS dst FROM lineitem""",
    "cycle": """
        SELECT least(p, q) AS src, greatest(p, q) AS dst FROM
        (SELECT p_partkey AS p, (p_partkey + 1) % (SELECT count(*) FROM part) AS q FROM part)""",
    "user_keys": _PAIR.format(
        a="user_id", b="k", t="(SELECT user_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events) WHERE k IS NOT NULL"
    ),
}

_U32 = "('0x' || substr(md5({}), 1, 8))::BIGINT"
ORDER = {
    "random": "SELECT v, row_number() OVER (ORDER BY md5('42:' || v), v) AS t FROM vs",
    "natural": "SELECT v, row_number() OVER (ORDER BY v) AS t FROM vs",
    "even_odd": f"SELECT v, row_number() OVER (ORDER BY v % 2, {_U32.format("'42:' || v")}, v) AS t FROM vs",
    "even_odd_ascending": "SELECT v, row_number() OVER (ORDER BY v % 2, v) AS t FROM vs",
}


#: Steps of a search over one component: a queue that is read on, or a stack that is popped.
_WALK = {
    "bfs": """walk AS (
  SELECT comp, [root] AS q, 0 AS i FROM roots UNION ALL
  SELECT comp, list_concat(q, list_filter(nb.l, lambda x: NOT list_contains(q, x))), i + 1 FROM walk JOIN nb ON nb.v = q[i + 1] WHERE i < len(q))""",
    "dfs": """walk AS (
  SELECT comp, []::BIGINT[] AS q, [root] AS stack, 0 AS i FROM roots UNION ALL
  SELECT comp, CASE WHEN list_contains(q, nb.v) THEN q ELSE list_append(q, nb.v) END,
         CASE WHEN list_contains(q, nb.v) THEN stack[:-2] ELSE list_concat(stack[:-2], list_reverse(list_filter(nb.l, lambda x: NOT list_contains(q, x)))) END,
         i + 1 FROM walk JOIN nb ON nb.v = stack[-1])""",
}


def searched(kind: str) -> str:
    """CTEs up to ord for a search order: seeded roots and components, neighbours by hash."""
    return f"""reach AS (SELECT v, v AS r FROM vs UNION SELECT reach.v, arcs.dst FROM reach JOIN arcs ON arcs.src = reach.r),
comps AS (SELECT v, min(r) AS comp FROM reach GROUP BY v),
roots AS (SELECT comp, first(v ORDER BY {_U32.format("'42:root:' || v")}, v) AS root FROM comps GROUP BY comp),
nb AS (SELECT src AS v, list(dst ORDER BY {_U32.format("'42:' || dst")}, dst) AS l FROM arcs GROUP BY src),
{_WALK[kind]},
found AS (SELECT comp, q FROM walk QUALIFY row_number() OVER (PARTITION BY comp ORDER BY i DESC) = 1),
ord AS (SELECT v, row_number() OVER (ORDER BY {_U32.format("'42:comp:' || comp")}, comp, pos) AS t
        FROM (SELECT comp, unnest(q) AS v, unnest(range(1, len(q) + 1)) AS pos FROM found))"""


def head(graph: str, order: str | None = None) -> str:
    """WITH clause up to e (edges), arcs, vs and ord."""
    text = f"""WITH RECURSIVE e AS ({GRAPH[graph]}),
arcs AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e),
vs AS (SELECT DISTINCT src AS v FROM arcs)"""
    if order in _WALK:
        return f"{text},\n{searched(order)}"
    return text + (f",\nord AS ({ORDER[order]})" if order else "")


def capacity(k: int, slack: int = 5) -> str:
    return f"(SELECT greatest(ceil(count(*) / {k}.0), floor(count(*) * {100 + slack} / (100.0 * {k})))::BIGINT FROM vs)"


def stateless(kind: str, k: int) -> str:
    """A placed CTE (v, t, part) from ord."""
    if kind == "balanced":
        rank = _U32.format("'42:tie:' || ((t - 1) // {k}) || ':' || p").replace("{k}", str(k))
        return f"""placed AS (SELECT v, t, p::INT AS part FROM (
  SELECT v, t, p, row_number() OVER (PARTITION BY v ORDER BY {rank} DESC, p) AS r FROM ord, range({k}) g(p)) WHERE r = (t - 1) % {k} + 1)"""
    form = {
        "balanced_lowest": f"(t - 1) % {k}",
        "chunking": f"(t - 1) // {capacity(k)}",
        "hashing": f"v % {k}",
        "hashing_md5": _U32.format("'0:hash:' || v") + f" % {k}",
    }[kind]
    return f"placed AS (SELECT v, t, ({form})::INT AS part FROM ord)"


def fold(
    k: int, policy: str = "greedy", weight: str = "linear", slack: int = 5, ties: str = "seeded", balance: str = "vertices",
    power: float = 2.0, big: bool = False,
) -> str:
    """A placed CTE (v, t, part): the stream folded row by row with lists as state."""
    size, load, c = "sizes[i + 1]", "loads[i + 1]", "cap"
    room = f"{load} + deg <= ecap" if balance == "edges" else f"{size} < {c}"
    w = {
        "none": "1.0::DOUBLE",
        "linear": f"(({c} - {size})::DOUBLE / {c})",
        "exp": f"(1.0::DOUBLE - exp(({size} - {c})::DOUBLE))",
        "power": f"(1.0::DOUBLE - pow({size}::DOUBLE / {c}, {power}::DOUBLE))",
    }[weight]
    count = "cnts[i + 1]"
    if weight == "none":
        greedy = count
    elif weight == "linear":
        greedy = f"{count} * (ecap - {load})" if balance == "edges" else f"{count} * ({c} - {size})"
    else:
        greedy = f"(CASE WHEN {count} = 0 THEN 0.0::DOUBLE ELSE {count} * {w} END)"
    tie = "0" if ties == "lowest" else _U32.format(f"'42:tie:' || {size} || ':' || i")
    edge = f"-{load}" if balance == "edges" else "0"
    rank = f"'l': {edge}, 'z': -{size}, 't': {tie}, 'n': -i"
    best = lambda score: f"-list_max(list_transform(ready, lambda i: {{'s': {score}, {rank}}})).n"
    extra, tri = "", ""
    if policy == "greedy":
        choice = best(greedy)
        if big:
            choice = f"CASE WHEN deg > bigger THEN {best('0')} ELSE {choice} END"
    elif policy == "triangles":
        ratio = f"(CASE WHEN {count} > 1 THEN 2.0::DOUBLE * closed[i + 1] / ({count} * ({count} - 1)) ELSE 0.0::DOUBLE END) * {w}"
        choice = best(f"{ratio}, 'g': {greedy}")
        tri = """,
wedge AS (SELECT a.t, list({'a': a.tu, 'b': b.tu}) AS ws FROM bk a JOIN bk b ON a.t = b.t AND b.tu < a.tu
          JOIN bk x ON x.t = a.tu AND x.tu = b.tu GROUP BY a.t)"""
        extra = f", list_transform(range({k}), lambda i: len(list_filter(ws, lambda w: parts[w.a] = i AND parts[w.b] = i))) AS closed"
    else:
        mark = _U32.format("'42:rg:' || t2") + " * list_sum(sc)"
        upto = "list_sum(sc[1:i + 1]) * 4294967296"
        pick = f"list_min(list_filter(range({k}), lambda i: {upto} > {mark}))"
        choice = f"CASE WHEN list_sum(sc) > 0 THEN {pick} ELSE {best('0')} END"
        zero = "0" if weight in ("none", "linear") else "0.0::DOUBLE"
        extra = f", list_transform(range({k}), lambda i: CASE WHEN {room} THEN {greedy} ELSE {zero} END) AS sc"
    inner2 = f"SELECT *{extra} FROM ({{0}})" if extra else "{0}"
    step = f"""
    SELECT f.t, f.parts, f.sizes, f.loads, b.t AS t2, b.deg, b.ws, {c}, ecap, bigger,
           list_transform(range({k}), lambda i: len(list_filter(list_transform(b.nb, lambda u: f.parts[u]), lambda p: p = i))) AS cnts,
           list_filter(range({k}), lambda i: {room.replace('sizes', 'f.sizes').replace('loads', 'f.loads').replace('deg', 'b.deg')}) AS ready
    FROM fold f JOIN back b ON b.t = f.t + 1, cst"""
    return f"""deg AS (SELECT src AS v, count(*) AS deg FROM arcs GROUP BY src),
bk AS (SELECT a.t, b.t AS tu FROM arcs JOIN ord a ON a.v = arcs.src JOIN ord b ON b.v = arcs.dst WHERE b.t < a.t){tri},
cst AS (SELECT {capacity(k, slack)} AS cap, (SELECT count(*) * {100 + slack} // (100 * {k}) FROM arcs) AS ecap,
               (SELECT 2 * avg(deg) FROM deg) AS bigger),
back AS (SELECT o.t, d.deg, coalesce(n.nb, []) AS nb, {"coalesce(w.ws, [])" if tri else "[]"} AS ws FROM ord o JOIN deg d ON d.v = o.v
         LEFT JOIN (SELECT t, list(tu) AS nb FROM bk GROUP BY t) n ON n.t = o.t{" LEFT JOIN wedge w ON w.t = o.t" if tri else ""}),
fold AS (
  SELECT 0::BIGINT AS t, []::BIGINT[] AS parts, list_transform(range({k}), lambda i: 0::BIGINT) AS sizes,
         list_transform(range({k}), lambda i: 0::BIGINT) AS loads
  UNION ALL
  SELECT t2, list_append(parts, p), list_transform(range({k}), lambda i: sizes[i + 1] + (i = p)::BIGINT),
         list_transform(range({k}), lambda i: loads[i + 1] + CASE WHEN i = p THEN deg ELSE 0 END)
  FROM (SELECT *, ({choice})::BIGINT AS p FROM ({inner2.format(step)}))),
placed AS (SELECT o.v, o.t, x.p::INT AS part FROM ord o JOIN
  (SELECT unnest(range(1, len(parts) + 1)) AS t, unnest(parts) AS p FROM (SELECT parts FROM fold ORDER BY t DESC LIMIT 1)) x ON x.t = o.t)"""


PARTS = "both_ends AS (SELECT e.src, e.dst, a.part AS p1, b.part AS p2, a.t AS t1, b.t AS t2 FROM e JOIN placed a ON a.v = e.src JOIN placed b ON b.v = e.dst)"


def generated(kind: str, degree: int = 10) -> str:
    """Degrees of a generated graph: a ring of the customers, or an edge for each between
    as many vertices as suppliers."""
    u = lambda tag, *keys: _U32.format("'42:" + tag + ":' || " + " || ':' || ".join(keys))
    keys = "SELECT DISTINCT c_custkey FROM customer WHERE c_custkey IS NOT NULL"
    if kind == "small_world":
        rows = f"""SELECT s AS src, CASE WHEN {u("rewire", "s", "o")} < {int(0.1 * 4294967296)} THEN {u("far", "s", "o")} % n ELSE (s + o) % n END AS dst
  FROM (SELECT row_number() OVER (ORDER BY c_custkey) - 1 AS s, count(*) OVER () AS n FROM ({keys})), range(1, {degree // 2 + 1}) b(o)"""
    else:
        cuts = [int(x * 4294967296) for x in (0.45, 0.45 + 0.15, 0.45 + 0.15 + 0.15)]
        x = u("rmat", "id", "level")
        q = f"CASE WHEN {x} < {cuts[0]} THEN 0 WHEN {x} < {cuts[1]} THEN 1 WHEN {x} < {cuts[2]} THEN 2 ELSE 3 END"
        scale = f"(SELECT greatest(1, ceil(log2(count(DISTINCT s_suppkey))))::BIGINT AS n FROM supplier)"
        rows = f"""SELECT sum((q // 2) * (1::BIGINT << (n - level)))::BIGINT AS src, sum((q % 2) * (1::BIGINT << (n - level)))::BIGINT AS dst
  FROM (SELECT id, level, n, {q} AS q FROM
    (SELECT c_custkey AS id, n, unnest(range(1, n + 1)) AS level FROM ({keys}), {scale})) GROUP BY id"""
    return f"""WITH rows AS ({rows}), arcs AS (SELECT src, dst FROM rows WHERE src <> dst UNION SELECT dst, src FROM rows WHERE src <> dst)
SELECT count(*) AS vertices, min(d) AS min_deg, max(d) AS max_deg, round(avg(d), 6) AS avg_deg FROM (SELECT src, count(*) AS d FROM arcs GROUP BY src)"""


METADATA = """
WITH RECURSIVE h AS (SELECT page_id AS v, regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS grp FROM pages),
g AS (SELECT grp, count(*) AS m, row_number() OVER (ORDER BY count(*) DESC, grp) AS r FROM h GROUP BY grp),
f AS (SELECT 0::BIGINT AS r, [0, 0, 0, 0]::BIGINT[] AS loads, NULL::VARCHAR AS grp, 0 AS part UNION ALL
  SELECT g.r, list_transform(range(4), lambda i: loads[i + 1] + CASE WHEN i = list_position(loads, list_min(loads)) - 1 THEN m ELSE 0 END),
         g.grp, list_position(loads, list_min(loads)) - 1 FROM f JOIN g ON g.r = f.r + 1)
SELECT h.v, f.part::INT AS part FROM h JOIN f ON h.grp = f.grp"""

KNN = """
WITH e AS (SELECT vec_id AS v, embedding::DOUBLE[] AS x FROM embeddings),
near AS (SELECT a.v AS a, b.v AS b FROM e a JOIN e b ON a.v <> b.v
         QUALIFY row_number() OVER (PARTITION BY a.v ORDER BY list_cosine_similarity(a.x, b.x) DESC, b.v) <= 8)
SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM near"""
