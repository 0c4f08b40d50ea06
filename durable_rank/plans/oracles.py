"""SQL for DuckDB that computes the same rows as the registered queries, by other means where there are any: unit by unit."""

from __future__ import annotations

from durable_rank.model import SHARE, DurableQuery
from durable_rank.sources.fixtures import EVENTS, PRIORITIES

ATTRIBUTES = {"quantity": "2 * round(q * 100)", "price": "floor(round(p) / 10)", "discount": "10 * round(d * 10000)", "tax": "12 * round(t * 10000)", "line": "1400 * n"}


def listed(words) -> str:
    return ", ".join(f"'{w}'" for w in words)


def unpivoted(scores: dict[str, str], source: str) -> str:
    return " UNION ALL ".join(f"SELECT '{w}' AS keyword, object_id, version_id, t_begin, t_end, CAST({s} AS BIGINT) AS score FROM {source} WHERE {s} > 0" for w, s in scores.items())


def attributes(growth: bool = False) -> str:
    thin = "WHERE l_orderkey % 4 <= greatest(year(l_shipdate) - 1996, 0)" if growth else ""
    return f"""items AS (SELECT l_partkey AS object_id, date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS t_begin, max(l_quantity) AS q, max(l_extendedprice) AS p, max(l_discount) AS d, max(l_tax) AS t, max(l_linenumber) AS n
        FROM lineitem {thin} GROUP BY 1, 2),
      held AS (SELECT *, object_id * 10000 + t_begin AS version_id, coalesce(lead(t_begin) OVER (PARTITION BY object_id ORDER BY t_begin), 2500) AS t_end FROM items WHERE t_begin < 2500),
      postings AS ({unpivoted(ATTRIBUTES, 'held')})"""


def carried(names: dict[str, str], value: str, by: str, epoch: str, object_id: str, source: str, many: int, end: int, kind: str) -> str:
    first = ", ".join(f"arg_max({value}, {by}) FILTER (WHERE {kind} = '{w}') AS {c}" for w, c in names.items())
    last = ", ".join(f"last_value({c} IGNORE NULLS) OVER (PARTITION BY object_id ORDER BY t_begin ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS {c}" for c in names.values())
    return f"""per AS (SELECT {object_id} AS object_id, CAST({epoch} AS BIGINT) AS t_begin, {first} FROM {source} WHERE {object_id} IS NOT NULL GROUP BY 1, 2),
      held AS (SELECT object_id, object_id * {many} + t_begin AS version_id, t_begin, coalesce(lead(t_begin) OVER (PARTITION BY object_id ORDER BY t_begin), {end}) AS t_end, {last} FROM per),
      postings AS ({unpivoted({w: f"coalesce({c}, 0)" for w, c in names.items()}, "(SELECT * FROM held WHERE t_end > t_begin)")})"""


def activity() -> str:
    return carried({e: f"e{i}" for i, e in enumerate(EVENTS)}, "CAST(round(value * 100) AS BIGINT)", "event_id", "floor((epoch(ts) - epoch(TIMESTAMP '2024-01-01')) / 3600)", "user_id", "events", 1000, 720, "event_type")


def customers() -> str:
    return carried({p: f"p{i}" for i, p in enumerate(PRIORITIES)}, "CAST(round(o_totalprice) AS BIGINT)", "o_orderkey", "date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))", "o_custkey", "orders", 10000, 2500, "o_orderpriority")


TEXT_VERSIONS = """docs AS (SELECT doc_id // 8 AS object_id, doc_id AS version_id, (doc_id % 8) * 45 + (doc_id * 17) % 45 AS t_begin, text, source FROM documents WHERE doc_id IS NOT NULL),
      after AS (SELECT *, coalesce(lead(t_begin) OVER (PARTITION BY object_id ORDER BY t_begin), 360) AS e FROM docs),
      versions AS (SELECT object_id, version_id, t_begin, CASE WHEN version_id % 11 = 0 THEN least(e, t_begin + 20) ELSE e END AS t_end, text, source FROM after)"""

MODELS = {
    "bm25": "ln(1 + (n - df + 0.5) / (df + 0.5)) * (tf * 2.2) / (tf + 1.2 * (0.25 + 0.75 * dl / (total / n)))",
    "bm25_printed": "ln(1 + (n - df + 0.5) / (df + 0.5)) * (tf * 1.75) / (tf + 0.75 * (1 - 1.2 + 1.2 * dl / (total / n)))",
    "pivoted": "(1 + ln(1 + ln(tf))) / (1 - 0.2 + 0.2 * dl / (total / n)) * ln((n + 1) / df)",
    "tfidf": "(1 + ln(tf)) * ln(1 + n / df)",
    "lm": "ln(1 + tf * total / (2000.0 * cf))",
}


def text(keywords, model: str = "bm25", versions: str = TEXT_VERSIONS, extra: str = "") -> str:
    return f"""{versions},
      split AS (SELECT *, regexp_extract_all(lower(text), '[a-z]+') AS words FROM versions),
      sized AS (SELECT *, len(words) AS dl FROM split WHERE len(words) > 0),
      totals AS (SELECT CAST(count(*) AS DOUBLE) AS n, CAST(sum(dl) AS DOUBLE) AS total FROM sized),
      tf AS (SELECT object_id, version_id, t_begin, t_end, dl, keyword, CAST(count(*) AS DOUBLE) AS tf {extra} FROM (SELECT * EXCLUDE (words), unnest(words) AS keyword FROM sized) WHERE keyword IN ({listed(keywords)}) GROUP BY ALL),
      df AS (SELECT keyword, CAST(count(*) AS DOUBLE) AS df, CAST(sum(tf) AS DOUBLE) AS cf FROM tf GROUP BY 1),
      postings AS (SELECT * FROM (SELECT keyword, object_id, version_id, t_begin, t_end {extra}, CAST(round(1000000 * ({MODELS[model]})) AS BIGINT) AS score FROM tf JOIN df USING (keyword), totals) WHERE score > 0)"""


CONVERSATIONS = "versions AS (SELECT conv_id AS object_id, conv_id * 32 + turn AS version_id, turn AS t_begin, turn + 1 AS t_end, text FROM conversations)"
PAGES = """bare AS (SELECT CAST('0x' || substr(md5(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)), 1, 12) AS BIGINT) AS object_id, page_id AS t_begin, regexp_replace(regexp_replace(html, '(?is)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>', ' ', 'g'), '<[^>]*>', ' ', 'g') AS text FROM pages),
      versions AS (SELECT object_id, t_begin AS version_id, t_begin, coalesce(lead(t_begin) OVER (PARTITION BY object_id ORDER BY t_begin), (SELECT max(page_id) + 1 FROM pages)) AS t_end, text FROM bare)"""


def hosts(keywords) -> str:
    return text(keywords, versions=PAGES)


def experts(keywords) -> str:
    """Sums by author in every unit; a unit is a version."""
    inner = text(keywords, extra=", source").replace("postings AS", "papers AS")
    inner = inner.replace("GROUP BY ALL", "GROUP BY ALL")
    return f"""{inner},
      postings AS (SELECT keyword, CAST(regexp_extract(source, '([0-9]+)$', 1) AS BIGINT) AS object_id, t AS version_id, t AS t_begin, t + 1 AS t_end, CAST(sum(score) AS BIGINT) AS score
        FROM (SELECT keyword, source, score, unnest(range(t_begin, t_end)) AS t FROM papers) GROUP BY 1, 2, 3)"""


def similar(like: int = 0) -> str:
    dot = "list_sum(list_transform(list_zip({0}, {1}), lambda x: CAST(x[1] AS DOUBLE) * CAST(x[2] AS DOUBLE)))"
    e, q = "embeddings.embedding", "q.embedding"
    return f"""q AS (SELECT embedding FROM embeddings WHERE vec_id = {like} LIMIT 1),
    s AS (SELECT CAST(label AS BIGINT) AS object_id, vec_id AS version_id, vec_id AS t_begin, CAST(round(greatest({dot.format(e, q)} / (sqrt({dot.format(e, e)}) * sqrt({dot.format(q, q)})), 0) * 1000000) AS BIGINT) AS score FROM embeddings, q WHERE vec_id IS NOT NULL),
    postings AS (SELECT 'similar' AS keyword, object_id, version_id, t_begin, coalesce(lead(t_begin) OVER (PARTITION BY object_id ORDER BY t_begin), t_begin + 1) AS t_end, score FROM s QUALIFY score > 0)"""


def versions(q: DurableQuery, where: str = "") -> str:
    every = f"HAVING count(DISTINCT keyword) = {len(q.keywords)}" if q.match == "all" else ""
    return f"""v AS (SELECT object_id, version_id, t_begin, t_end, greatest(t_begin, {q.qb}) AS a, least(t_end, {q.qe}) AS b, CAST(sum(score) AS BIGINT) AS score FROM postings
        WHERE keyword IN ({listed(q.keywords)}) AND t_begin < {q.qe} AND t_end > {q.qb} {where} GROUP BY 1, 2, 3, 4 {every})"""


def ranked(q: DurableQuery) -> str:
    return f"""{versions(q)},
      u AS (SELECT object_id, score, unnest(range(a, b)) AS t FROM v),
      top AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY t ORDER BY score DESC, object_id) AS place FROM u) WHERE place <= {q.k})"""


def durable(source: str, q: DurableQuery, threshold: bool = True) -> str:
    keep = f"HAVING count(*) * {SHARE} >= {round(q.r * SHARE)} * {q.length}" if threshold else ""
    return f"WITH {source}, {ranked(q)} SELECT object_id, CAST(count(*) AS BIGINT) AS durable_units, count(*) / CAST({q.length} AS DOUBLE) AS share FROM top GROUP BY 1 {keep}"


def durable_set(q: DurableQuery) -> str:
    return f"SELECT object_id FROM top GROUP BY 1 HAVING count(*) * {SHARE} >= {round(q.r * SHARE)} * {q.length}"


def continuous(source: str, q: DurableQuery) -> str:
    return f"""WITH {source}, {ranked(q)}, i AS (SELECT object_id, t - row_number() OVER (PARTITION BY object_id ORDER BY t) AS island FROM top),
      runs AS (SELECT object_id, island, count(*) AS n FROM i GROUP BY 1, 2)
      SELECT object_id, CAST(max(n) AS BIGINT) AS run FROM runs GROUP BY 1 HAVING max(n) * {SHARE} >= {round(q.r * SHARE)} * {q.length}"""


def interval(q: DurableQuery, how: str, gaps: str = "zero") -> str:
    """Rows rank, object_id, value, after `ranked` or `versions`."""
    held = "sum(b - a)"
    value = {
        "max": "max(score)",
        "min": f"CASE WHEN {held} < {q.length} THEN 0 ELSE min(score) END" if gaps == "zero" else "min(score)",
        "avg": f"floor(CAST(sum(score * (b - a)) AS DOUBLE) / {q.length if gaps == 'zero' else held})",
        "version_avg": "floor(avg(score))",
    }[how]
    return f"""SELECT CAST(row_number() OVER (ORDER BY value DESC, object_id) AS INTEGER) AS "rank", object_id, value FROM (SELECT object_id, CAST({value} AS BIGINT) AS value FROM v GROUP BY 1) WHERE value > 0 ORDER BY value DESC, object_id LIMIT {q.k}"""


def baseline(source: str, q: DurableQuery, how: str, gaps: str = "zero") -> str:
    return f"WITH {source}, {versions(q)} {interval(q, how, gaps)}"


def difference(source: str, q: DurableQuery, how: str) -> str:
    return f"""WITH {source}, {ranked(q)}, d AS ({durable_set(q)}), o AS ({interval(q, how)}),
      c AS (SELECT count(*) AS answers, count(*) FILTER (WHERE object_id NOT IN (SELECT object_id FROM o)) AS missing FROM d)
      SELECT answers, missing, CASE WHEN answers > 0 THEN missing * 100.0::DOUBLE / answers END AS percent FROM c"""


def tuned(q: DurableQuery, size: int) -> str:
    return f"SELECT object_id, CAST(count(*) AS BIGINT) AS durable_units FROM top GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT {size}"


def differences(source: str, queries: list[tuple[int, int, DurableQuery]]) -> str:
    """Cells of the workload of differences: durable answers that the rankings by least, greatest and mean score lack."""
    log = ", ".join(f"({i}, {w}, {n}, {q.qb}, {q.qe}, {q.k}, {round(q.r * SHARE)})" for i, (w, n, q) in enumerate(queries))
    words = ", ".join(f"({i}, '{x}')" for i, (_, _, q) in enumerate(queries) for x in q.keywords)
    return f"""WITH {source}, q(query_id, w, length, qb, qe, k, r) AS (VALUES {log}), kw(query_id, keyword) AS (VALUES {words}),
    v AS (SELECT query_id, qb, qe, k, r, object_id, greatest(t_begin, qb) AS a, least(t_end, qe) AS b, sum(score) AS score FROM postings JOIN kw USING (keyword) JOIN q USING (query_id)
          WHERE t_begin < qe AND t_end > qb AND score > 0 GROUP BY query_id, qb, qe, k, r, object_id, version_id, t_begin, t_end),
    top AS (SELECT query_id, qe - qb AS len, r, object_id, t FROM (SELECT *, unnest(range(a, b)) AS t FROM v) QUALIFY row_number() OVER (PARTITION BY query_id, t ORDER BY score DESC, object_id) <= k),
    own AS (SELECT query_id, object_id FROM top GROUP BY query_id, object_id, len, r HAVING count(*) * {SHARE} >= r * len),
    per AS (SELECT query_id, k, object_id, max(score) AS hi, CASE WHEN sum(b - a) < qe - qb THEN 0 ELSE min(score) END AS lo, floor(sum(score * (b - a)) / (qe - qb)) AS mean FROM v GROUP BY query_id, k, qb, qe, object_id),
    long AS (SELECT query_id, k, object_id, 'max' AS other, hi AS value FROM per UNION ALL SELECT query_id, k, object_id, 'min', lo FROM per UNION ALL SELECT query_id, k, object_id, 'avg', mean FROM per),
    best AS (SELECT query_id, object_id, other FROM long WHERE value > 0 QUALIFY row_number() OVER (PARTITION BY query_id, other ORDER BY value DESC, object_id) <= k),
    each AS (SELECT w, length, query_id, object_id, h.other, best.query_id IS NULL AS lacks FROM own JOIN q USING (query_id) CROSS JOIN (VALUES ('min'), ('max'), ('avg')) h(other) LEFT JOIN best USING (query_id, object_id, other))
    SELECT w, length, other, count(DISTINCT query_id) AS queries, count(*) AS answers, count(*) FILTER (WHERE lacks) AS missing, count(*) FILTER (WHERE lacks) * 100.0 / count(*) AS percent FROM each GROUP BY 1, 2, 3"""
