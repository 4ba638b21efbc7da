"""SQL fragments shared by the oracles."""

from __future__ import annotations

from skeletoncc.functions import uniform_sql
from skeletoncc.sources import OFFSET, PRIME, STRIDE, WORD

PARTSUPP = "SELECT l_partkey AS row_id, l_suppkey AS col_id, sum(l_quantity) AS value FROM lineitem GROUP BY 1, 2 HAVING sum(l_quantity) <> 0"
EMBED = "SELECT * FROM (SELECT vec_id AS row_id, unnest(range(len(embedding)))::BIGINT AS col_id, unnest(embedding)::DOUBLE AS value FROM embeddings) WHERE value <> 0"
BRANDNATION = """SELECT (dense_rank() OVER (ORDER BY p_brand) - 1)::BIGINT AS row_id, c_nationkey::BIGINT AS col_id, value FROM (
  SELECT p_brand, c_nationkey, sum(l_extendedprice * (1 - l_discount)) AS value FROM lineitem JOIN part ON l_partkey = p_partkey
  JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2)"""
CUSTMONTH = "SELECT o_custkey AS row_id, month(o_orderdate)::BIGINT AS col_id, sum(o_totalprice) AS value FROM orders GROUP BY 1, 2"
USERACT = """SELECT user_id AS row_id, (t.n * 24 + hour(ts))::BIGINT AS col_id, count(*)::DOUBLE AS value FROM events
  JOIN (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS n FROM (SELECT DISTINCT event_type FROM events)) t USING (event_type) GROUP BY 1, 2"""


def tokens(table: str, item: str, text: str) -> str:
    return f"SELECT {item} AS row_id, unnest(regexp_extract_all(lower({text}), '{WORD}', 1)) AS term FROM {table}"


def terms(words: str, n: int) -> str:
    return f"SELECT term, (row_number() OVER (ORDER BY score DESC, term) - 1)::BIGINT AS col_id, score FROM (SELECT term, count(*)::DOUBLE AS score FROM ({words}) GROUP BY term ORDER BY score DESC, term LIMIT {n})"


def text_cells(words: str, chosen: str) -> str:
    return f"SELECT row_id, col_id, count(*)::DOUBLE AS value FROM ({words}) JOIN ({chosen}) USING (term) GROUP BY 1, 2"


DOC_WORDS = tokens("documents", "doc_id", "text")
DOCTERM = text_cells(DOC_WORDS, terms(DOC_WORDS, 2000))
CONV_WORDS = tokens("conversations", "conv_id", "text")
CONVTERM = text_cells(CONV_WORDS, terms(CONV_WORDS, 500))
HOST_TABLE = """(SELECT dense_rank() OVER (ORDER BY host) - 1 AS host_id, text FROM (
  SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, regexp_replace(html, '<[^>]*>', ' ', 'g') AS text FROM pages))"""
HOST_WORDS = tokens(HOST_TABLE, "host_id", "text")
HOSTTERM = text_cells(HOST_WORDS, terms(HOST_WORDS, 500))


#: size of the square planted matrix over all keys
KEYS = "(SELECT least((SELECT count(*) FROM customer), (SELECT count(*) FROM part)))"


def block_sql(item: str, m: int | str, k: int = 5) -> str:
    return f"floor((({item} * {STRIDE} + {OFFSET}) % {m}) * {k} / {m}::DOUBLE)::INTEGER"


def planted_sql(m: int | str, e: float, k: int = 5, seed: int = 1) -> str:
    x1 = f"((r.id * 31337 + c.id * 7331 + {seed * 101 + 17}) % {PRIME})"
    x2 = f"(({x1} * {x1} + 12345) % {PRIME})"
    flip = f"(({x2} * {x2} + r.id + c.id) % {PRIME})"
    return f"""SELECT r.id AS row_id, c.id AS col_id, 1.0::DOUBLE AS value FROM (SELECT c_custkey AS id FROM customer WHERE c_custkey < {m}) r,
  (SELECT p_partkey AS id FROM part WHERE p_partkey < {m}) c WHERE ({block_sql('r.id', m, k)} = {block_sql('c.id', m, k)}) <> ({flip} < {int(e * PRIME)})"""


def race_sql(probs: str, limit: int, seed: int) -> str:
    """(id, prob, key) of the first items of the race."""
    return f"SELECT id, prob, -ln({uniform_sql('id', seed)}) / prob AS key FROM ({probs}) WHERE prob > 0 ORDER BY key, id LIMIT {limit}"


def norms_sql(cells: str, axis: str) -> str:
    return f"SELECT {axis}_id AS id, count(*) AS n_cells, sum(value * value) AS norm FROM ({cells}) GROUP BY 1"


def probs_sql(norms: str) -> str:
    return f"SELECT id, norm / sum(norm) OVER () AS prob FROM ({norms})"


def kmeans_chain(cells: str, k: int, l: int, rounds: int) -> str:  # noqa: E741
    """WITH list of a full squared-error alternation from id mod k; ends in r<rounds> and c<rounds> (id, cluster)."""
    return alternation_chain(cells, k, l, rounds, "kmeans")


def alternation_chain(cells: str, k: int, l: int, rounds: int, objective: str) -> str:  # noqa: E741
    parts = [f"m AS MATERIALIZED ({cells})", f"r0 AS (SELECT DISTINCT row_id AS id, (row_id % {k})::INTEGER AS cluster FROM m)", f"c0 AS (SELECT DISTINCT col_id AS id, (col_id % {l})::INTEGER AS cluster FROM m)"]
    for i in range(1, rounds + 1):
        for axis, other, own, far in (("row", "col", "r", "c"), ("col", "row", "c", "r")):
            far_labels = f"{far}{i - 1}" if axis == "row" else f"{far}{i}"
            s, n, b = f"{own}s{i}", f"{own}n{i}", f"{own}b{i}"
            parts.append(f"{s} AS MATERIALIZED (SELECT {axis}_id AS id, f.cluster AS h, sum(value) AS v FROM m JOIN {far_labels} f ON f.id = m.{other}_id GROUP BY 1, 2)")
            parts.append(f"{n} AS (SELECT cluster AS g, count(*) AS n FROM {own}{i - 1} GROUP BY 1)")
            parts.append(f"{n}o AS (SELECT cluster AS h, count(*) AS n FROM {far_labels} GROUP BY 1)")
            parts.append(f"""{b} AS MATERIALIZED (SELECT g.g, o.h, g.n AS ng, o.n AS nh, coalesce(t.v, 0) AS t FROM {n} g CROSS JOIN {n}o o
              LEFT JOIN (SELECT l.cluster AS g, s.h, sum(s.v) AS v FROM {s} s JOIN {own}{i - 1} l USING (id) GROUP BY 1, 2) t ON t.g = g.g AND t.h = o.h)""")
            if objective == "kmeans":
                slope, base = "-2 * t / (ng * nh)", "sum(nh * (t / (ng * nh)) * (t / (ng * nh)))"
            elif objective == "itc":
                slope, base = "CASE WHEN t > 0 THEN -ln(t / mass) ELSE 1e15 END", "CASE WHEN max(mass) > 0 THEN 0 ELSE 1e15 END"
            elif objective == "idiv":
                slope, base = "CASE WHEN t > 0 THEN -ln(t / (ng * nh)) ELSE 1e15 END", "sum(t / ng)"
            else:
                p = "least(1.0, t / (ng * nh))"
                lp, lq = f"CASE WHEN {p} > 0 THEN ln({p}) ELSE -1e15 END", f"CASE WHEN 1 - {p} > 0 THEN ln(1 - {p}) ELSE -1e15 END"
                slope, base = f"-(({lp}) - ({lq}))", f"-sum(nh * ({lq}))"
            parts.append(f"{b}m AS (SELECT *, sum(t) OVER (PARTITION BY g) AS mass FROM {b})")
            parts.append(f"{b}a AS MATERIALIZED (SELECT g, h, {slope} AS slope FROM {b}m)")
            parts.append(f"{b}z AS MATERIALIZED (SELECT g, {base} AS base FROM {b}m GROUP BY g)")
            parts.append(f"""{own}{i} AS MATERIALIZED (SELECT id, arg_min(g, (score, g))::INTEGER AS cluster FROM (
              SELECT s.id, z.g, z.base + sum(s.v * a.slope) AS score FROM {s} s JOIN {b}a a USING (h) JOIN {b}z z USING (g) GROUP BY s.id, z.g, z.base) GROUP BY id)""")
    return ",\n".join(parts)
