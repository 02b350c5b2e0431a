"""DuckDB SQL that states trees, query batches and answers independently of the engines."""

from __future__ import annotations

_TOKENS = "list_distinct(list_filter(string_split_regex(lower(coalesce({t}, '')), '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> ''))"


def tokens(text: str) -> str:
    return _TOKENS.format(t=text)


def _label(tag: str, text: str | None, path: str, source: str) -> str:
    words = f"list_distinct(list_concat(['{tag}'], {tokens(text)}))" if text else f"['{tag}']"
    return f"SELECT {path} AS path, '{tag}' AS tag, unnest({words}) AS word FROM {source}"


def _text(above: str, rows: str) -> str:
    """CTEs lines and sentences over a CTE with columns ``above`` and text."""
    return f"""
lines AS (SELECT * FROM (SELECT {above}, unnest(range(len(x))) AS line_no, unnest(x) AS line FROM (SELECT *, string_split(coalesce(text, ''), chr(10)) AS x FROM {rows})) WHERE trim(line) <> ''),
sentences AS (SELECT * FROM (SELECT {above}, line_no, unnest(range(len(x))) AS sentence_no, unnest(x) AS sentence FROM (SELECT *, string_split_regex(line, '[.!?]+') AS x FROM lines)) WHERE trim(sentence) <> '')"""


def _union(parts: list[str]) -> str:
    return "posts AS (" + "\n UNION ALL ".join(parts) + ")"


CORPUS = (
    """src AS (SELECT source, row_number() OVER (ORDER BY source NULLS FIRST) - 1 AS s FROM (SELECT DISTINCT source FROM documents WHERE doc_id IS NOT NULL)),
lng AS (SELECT lang, row_number() OVER (ORDER BY lang NULLS FIRST) - 1 AS l FROM (SELECT DISTINCT lang FROM documents WHERE doc_id IS NOT NULL)),
docs AS (SELECT d.doc_id, d.text, d.source, d.lang, s, l FROM documents d JOIN src ON d.source IS NOT DISTINCT FROM src.source JOIN lng ON d.lang IS NOT DISTINCT FROM lng.lang WHERE doc_id IS NOT NULL),"""
    + _text("s, l, doc_id", "docs")
    + ",\n"
    + _union([
        "SELECT [0::BIGINT] AS path, 'corpus' AS tag, 'corpus' AS word",
        _label("source", "source", "[0, s]", "(SELECT DISTINCT source, s FROM docs)"),
        _label("lang", "lang", "[0, s, l]", "(SELECT DISTINCT lang, s, l FROM docs)"),
        _label("document", None, "[0, s, l, doc_id]", "docs"),
        _label("line", None, "[0, s, l, doc_id, line_no]", "lines"),
        _label("sentence", "sentence", "[0, s, l, doc_id, line_no, sentence_no]", "sentences"),
    ])
)
TRADE = """cust AS (SELECT n_regionkey AS r, n_nationkey AS n, c.* FROM customer c JOIN nation ON c_nationkey = n_nationkey),
ords AS (SELECT r, n, c_custkey, o.* FROM orders o JOIN cust ON o_custkey = c_custkey),
items AS (SELECT r, n, c_custkey, o_orderkey, i.* FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity, l_returnflag, l_linestatus) - 1 AS line FROM lineitem) i JOIN ords ON l_orderkey = o_orderkey),
""" + _union([
    "SELECT [0::BIGINT] AS path, 'trade' AS tag, 'trade' AS word",
    _label("region", "r_name", "[0::BIGINT, r_regionkey]", "region"),
    _label("nation", "n_name", "[0::BIGINT, n_regionkey, n_nationkey]", "nation"),
    _label("customer", "concat_ws(' ', c_name, c_mktsegment)", "[0::BIGINT, r, n, c_custkey]", "cust"),
    _label("order", "concat_ws(' ', o_orderstatus, o_orderpriority)", "[0::BIGINT, r, n, c_custkey, o_orderkey]", "ords"),
    _label("item", "concat_ws(' ', l_returnflag, l_linestatus)", "[0::BIGINT, r, n, c_custkey, o_orderkey, line]", "items"),
    _label("part", "concat_ws(' ', p_name, p_brand, p_type)", "[0::BIGINT, r, n, c_custkey, o_orderkey, line, 0]", "items JOIN part ON l_partkey = p_partkey"),
])
DIALOGUE = (
    "turns AS (SELECT conv_id, turn, role, text FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL),"
    + _text("conv_id, turn", "turns")
    + ",\n"
    + _union([
        "SELECT [0::BIGINT] AS path, 'dialogue' AS tag, 'dialogue' AS word",
        _label("conversation", None, "[0, conv_id]", "(SELECT DISTINCT conv_id FROM turns)"),
        _label("turn", "role", "[0, conv_id, turn]", "turns"),
        _label("line", None, "[0, conv_id, turn, line_no]", "lines"),
        _label("sentence", "sentence", "[0, conv_id, turn, line_no, sentence_no]", "sentences"),
    ])
)
_EVENT = "concat_ws(' ', event_type, 'k' || json_extract_string(props, '$.k'), 'band' || CAST(CAST(floor(value / 10) AS BIGINT) AS VARCHAR))"
ACTIVITY = "ev AS (SELECT *, date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS day FROM events),\n" + _union([
    "SELECT [0::BIGINT] AS path, 'activity' AS tag, 'activity' AS word",
    _label("user", None, "[0, user_id]", "(SELECT DISTINCT user_id FROM ev)"),
    _label("day", None, "[0, user_id, day]", "(SELECT DISTINCT user_id, day FROM ev)"),
    _label("event", _EVENT, "[0, user_id, day, event_id]", "ev"),
])
TREES = {"corpus": CORPUS, "trade": TRADE, "dialogue": DIALOGUE, "activity": ACTIVITY}

FREQ = "freq AS (SELECT word, count(*) AS n FROM posts GROUP BY word)"


def school_posts(lists: dict[str, list[str]]) -> str:
    rows = ", ".join(f"('{w}', {[int(x) for x in i.split('.')]})" for w, ids in lists.items() for i in ids)
    return f"posts AS (SELECT word, path::BIGINT[] AS path, 'n' AS tag FROM (VALUES {rows}) v(word, path))"


def given(queries: dict[int, list[str]]) -> str:
    rows = ", ".join(f"({q}, '{w}')" for q, ws in queries.items() for w in dict.fromkeys(x.lower() for x in ws))
    return f"asked AS (SELECT * FROM (VALUES {rows}) v(query_id, word))"


def natural(cells: list[tuple[int, ...]], n: int) -> str:
    """The batch that plans.workloads.natural makes."""
    wanted = sorted({f for c in cells for f in c})
    bands = ",\n".join(f"band{f} AS (SELECT word, row_number() OVER (ORDER BY abs(n - {f}), word) AS r FROM freq)" for f in wanted)
    parts = []
    for c, cell in enumerate(cells):
        seen: dict[int, int] = {}
        for f in cell:
            j = seen[f] = seen.get(f, -1) + 1
            parts.append(f"SELECT {1000 * c} + r - {j * n} AS query_id, {len(cell)} AS size, word FROM band{f} WHERE r > {j * n} AND r <= {(j + 1) * n}")
    return f"{FREQ},\n{bands},\nplanned AS ({' UNION ALL '.join(parts)}),\nasked AS (SELECT query_id, word FROM planned WHERE query_id IN (SELECT query_id FROM planned GROUP BY query_id HAVING count(*) = any_value(size)))"


#: Nodes with every keyword of a query at or below them, by counting different keywords: no masks, which engines use.
HITS = """numbered AS (SELECT query_id, word, count(*) OVER (PARTITION BY query_id) AS k FROM (SELECT DISTINCT query_id, word FROM asked)),
hits AS (SELECT query_id, k, word, path FROM numbered JOIN posts USING (word)),
above AS (SELECT query_id, k, word, unnest(list_transform(range(1, len(path) + 1), lambda d: path[1:d])) AS node FROM hits),
every AS (SELECT query_id, k, node FROM above GROUP BY query_id, k, node HAVING count(DISTINCT word) = k)"""
#: Those that are no proper prefix of another one.
ROOTS = """higher AS (SELECT DISTINCT query_id, unnest(list_transform(range(1, len(node)), lambda d: node[1:d])) AS node FROM every),
roots AS (SELECT query_id, node FROM every e WHERE NOT EXISTS (SELECT 1 FROM higher h WHERE h.query_id = e.query_id AND h.node = e.node))"""
#: The same by EXISTS over pairs of nodes and postings, as the declarative query states it.
NESTED = """numbered AS (SELECT DISTINCT query_id, word FROM asked),
hits AS (SELECT query_id, word, path FROM numbered JOIN posts USING (word)),
nodes AS (SELECT DISTINCT query_id, unnest(list_transform(range(1, len(path) + 1), lambda d: path[1:d])) AS node FROM hits),
every AS (SELECT query_id, node FROM nodes v WHERE NOT EXISTS (SELECT 1 FROM numbered q WHERE q.query_id = v.query_id AND NOT EXISTS (SELECT 1 FROM hits h WHERE h.query_id = v.query_id AND h.word = q.word AND h.path[1:len(v.node)] = v.node))),
roots AS (SELECT query_id, node FROM every v WHERE NOT EXISTS (SELECT 1 FROM every c WHERE c.query_id = v.query_id AND len(c.node) > len(v.node) AND c.node[1:len(v.node)] = v.node))"""
#: Every LCA as the definition has it: the nodes of one list, folded with each node of the next.
LCAS = """placed AS (SELECT query_id, k, word, path, dense_rank() OVER (PARTITION BY query_id ORDER BY word) AS i FROM hits),
folded AS (SELECT query_id, k, i, path AS node FROM placed WHERE i = 1
  UNION SELECT f.query_id, f.k, p.i, f.node[1:len(list_filter(range(1, least(len(f.node), len(p.path)) + 1), lambda d: f.node[1:d] = p.path[1:d]))] FROM folded f JOIN placed p ON p.query_id = f.query_id AND p.i = f.i + 1),
lcas AS (SELECT query_id, node FROM folded WHERE i = k)"""
#: For lists too long to fold: a node with all keywords that holds one itself or has hits below two children.
LCAS_BY_CHILD = """sides AS (SELECT h.query_id, e.k, e.node, count(DISTINCT h.path[1:len(e.node) + 1]) AS children, bool_or(len(h.path) = len(e.node)) AS own
  FROM every e JOIN (SELECT query_id, path, unnest(list_transform(range(1, len(path) + 1), lambda d: path[1:d])) AS up FROM hits) h ON h.query_id = e.query_id AND h.up = e.node GROUP BY 1, 2, 3),
lcas AS (SELECT query_id, node FROM sides WHERE own OR (k > 1 AND children >= 2))"""
SHOW = "SELECT CAST(query_id AS INT) AS query_id, array_to_string(node, '.') AS dewey, CAST(len(node) AS INT) AS depth FROM "


def roots(tree: str, asked: str, final: str = SHOW + "roots", nested: bool = False) -> str:
    return f"WITH {tree},\n{asked},\n{NESTED if nested else HITS + ',' + chr(10) + ROOTS}\n{final}"


def all_lcas(tree: str, asked: str, fold: bool = True) -> str:
    return f"WITH {'RECURSIVE ' if fold else ''}{tree},\n{asked},\n{HITS},\n{LCAS if fold else LCAS_BY_CHILD}\n{SHOW}lcas"
