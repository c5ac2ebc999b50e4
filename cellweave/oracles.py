"""DuckDB SQL for the arrays and what is computed from them, derived by other routes than the Spark code takes."""

from __future__ import annotations

BUY = "lineitem JOIN orders ON l_orderkey = o_orderkey"
DAY = "date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))"

# Each gives i0, i1, ..., x with x <> 0.
TENSOR = {
    "purchase3": f"SELECT o_custkey AS i0, l_partkey AS i1, l_suppkey AS i2, sum(l_quantity) AS x FROM {BUY} GROUP BY ALL HAVING sum(l_quantity) <> 0",
    "purchase4": f"SELECT o_custkey AS i0, l_partkey AS i1, l_suppkey AS i2, CAST({DAY} AS BIGINT) AS i3, sum(l_quantity) AS x FROM {BUY} GROUP BY ALL HAVING sum(l_quantity) <> 0",
    "star5": f"""SELECT CAST(c_nationkey AS BIGINT) AS i0, l_partkey AS i1, l_suppkey AS i2,
        CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS BIGINT) AS i3,
        CAST(CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 WHEN 'R' THEN 2 END AS BIGINT) AS i4, sum(l_quantity) AS x
      FROM {BUY} JOIN customer ON o_custkey = c_custkey GROUP BY ALL HAVING sum(l_quantity) <> 0""",
    "brand3": f"""SELECT CAST(c_nationkey AS BIGINT) AS i0, CAST(replace(p_brand, 'Brand#', '') AS BIGINT) - 1 AS i1,
        CAST(left(o_orderpriority, 1) AS BIGINT) - 1 AS i2, sum(l_quantity) AS x
      FROM {BUY} JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY ALL HAVING sum(l_quantity) <> 0""",
    "events4": """SELECT user_id AS i0, e.rank AS i1, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS i2,
        CAST(json_extract(props, '$.k') AS BIGINT) AS i3, CAST(count(*) AS DOUBLE) AS x
      FROM events JOIN (SELECT event_type AS t, row_number() OVER (ORDER BY event_type) - 1 AS rank FROM (SELECT DISTINCT event_type FROM events)) e ON event_type = e.t
      GROUP BY ALL""",
    "planted": """SELECT a.i AS i0, b.i AS i1, c.i AS i2,
        CAST(((a.i * 2 + 1) % 5 + 1) * ((b.i * 2 + 2) % 5 + 1) * ((c.i * 2 + 3) % 5 + 1)
          + ((a.i * 3 + 3) % 7 + 1) * ((b.i * 3 + 5) % 7 + 1) * ((c.i * 3 + 7) % 7 + 1) AS DOUBLE) AS x
      FROM range(12) a(i), range(10) b(i), range(8) c(i)""",
    "synth3": """SELECT (l_orderkey * 7919 + (l_orderkey // 2) * 31 + 1) % 500 AS i0, (l_partkey * 104729 + (l_partkey // 3) * 31 + 2) % 400 AS i1,
        (l_suppkey * 1299709 + (l_suppkey // 4) * 31 + 3) % 300 AS i2, sum(l_quantity) AS x FROM lineitem GROUP BY ALL HAVING sum(l_quantity) <> 0""",
    "trigram3": """SELECT a.idx AS i0, b.idx AS i1, c.idx AS i2, CAST(count(*) AS DOUBLE) AS x
      FROM (SELECT unnest(list_zip(w, w[2:], w[3:])) AS z FROM (SELECT string_split(text, ' ') AS w FROM documents) WHERE len(w) > 2) s
      JOIN dict a ON s.z[1] = a.word JOIN dict b ON s.z[2] = b.word JOIN dict c ON s.z[3] = c.word GROUP BY ALL""",
    "token3": """SELECT s.idx AS i0, l.idx AS i1, t.idx AS i2, CAST(count(*) AS DOUBLE) AS x
      FROM tok JOIN (SELECT source, row_number() OVER (ORDER BY source) - 1 AS idx FROM (SELECT DISTINCT source FROM tok)) s USING (source)
      JOIN (SELECT lang, row_number() OVER (ORDER BY lang) - 1 AS idx FROM (SELECT DISTINCT lang FROM tok)) l USING (lang)
      JOIN (SELECT token, row_number() OVER (ORDER BY token) - 1 AS idx FROM (SELECT DISTINCT token FROM tok)) t USING (token) GROUP BY ALL""",
    "embed3": """SELECT vec_id AS i0, dim - 1 AS i1, CAST(label AS BIGINT) AS i2, CAST(e AS DOUBLE) AS x
      FROM (SELECT vec_id, label, unnest(embedding) AS e, generate_subscripts(embedding, 1) AS dim FROM embeddings) WHERE e <> 0""",
    "dialog3": """SELECT conv_id AS i0, CAST(CASE role WHEN 'assistant' THEN 0 WHEN 'system' THEN 1 WHEN 'user' THEN 2 END AS BIGINT) AS i1, turn AS i2,
        CAST(sum(length(text)) AS DOUBLE) AS x FROM conversations GROUP BY ALL HAVING sum(length(text)) <> 0""",
    "page3": """SELECT h.idx AS i0, CAST(p.depth AS BIGINT) AS i1, p.size AS i2, CAST(count(*) AS DOUBLE) AS x FROM
      (SELECT regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS host, len(string_split(regexp_replace(url, '^[a-z]+://[^/]*/?', ''), '/')) AS depth,
        CAST(floor(length(html) / 1000) AS BIGINT) AS size FROM pages WHERE url IS NOT NULL AND html IS NOT NULL) p
      JOIN (SELECT host, row_number() OVER (ORDER BY host) - 1 AS idx FROM (SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS host FROM pages)) h USING (host) GROUP BY ALL""",
}
ORDER = {"purchase3": 3, "purchase4": 4, "star5": 5, "brand3": 3, "events4": 4, "synth3": 3, "trigram3": 3, "token3": 3, "embed3": 3, "dialog3": 3, "page3": 3, "planted": 3}
BEFORE = {
    "trigram3": "dict AS (SELECT word, row_number() OVER (ORDER BY word) - 1 AS idx FROM (SELECT DISTINCT unnest(string_split(text, ' ')) AS word FROM documents)), ",
    "token3": "tok AS (SELECT source, lang, token FROM (SELECT source, lang, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS token FROM documents) WHERE token <> ''), ",
}


def tensor(name: str, alias: str = "t") -> str:
    """A WITH clause that ends in the array's table."""
    return f"WITH {BEFORE.get(name, '')}{alias} AS ({TENSOR[name]})"


def number(mode: int, r: int, idx: str) -> str:
    """The modular start of a factor's element."""
    return f"CAST(({idx} * {2 * r + 3} + {7 * (mode + 1)}) % 11 + 1 AS DOUBLE)"


def r6(x: str) -> str:
    return f"round({x}, 6) + 0.0"


def mttkrp(name: str, mode: int, rank: int = 2) -> str:
    """Sums over the unfolded matrix: cells are grouped by column first, and each column is weighted once."""
    n = ORDER[name]
    others = [m for m in range(n) if m != mode]
    cols = ", ".join(f"i{m}" for m in others)
    weights = [" * ".join(number(m, r, f"i{m}") for m in others) for r in range(rank)]
    columns = f"c AS (SELECT {cols}, {', '.join(f'{w} AS w{r}' for r, w in enumerate(weights))} FROM (SELECT DISTINCT {cols} FROM t))"
    return f"{tensor(name)}, {columns} SELECT i{mode} AS idx, {', '.join(f'sum(x * w{r}) AS m{r}' for r in range(rank))} FROM t JOIN c USING ({cols}) GROUP BY 1"


def sweep(name: str, what: str = "summary", sweeps: int = 1) -> str:
    """ALS sweeps of rank 2 from the modular start, as a chain of tables; the 2 x 2 inverse in closed form. what: summary and factors
    of the last sweep, or history, a row a sweep."""
    n = ORDER[name]
    parts = [f"f{m}_0 AS (SELECT DISTINCT i{m} AS idx, {number(m, 0, f'i{m}')} AS a0, {number(m, 1, f'i{m}')} AS a1 FROM t)" for m in range(n)]
    version = dict.fromkeys(range(n), 0)
    for m in range(n):
        parts.append(f"g{m}_0 AS (SELECT sum(a0 * a0) AS g00, sum(a0 * a1) AS g01, sum(a1 * a1) AS g11 FROM f{m}_0)")
    parts.append("nn AS (SELECT sum(x * x) AS nn FROM t)")
    results = []
    for k in range(1, sweeps + 1):
        for m in range(n):
            own, others = f"{m}_{k}", [o for o in range(n) if o != m]
            joins = " ".join(f"JOIN f{o}_{version[o]} q{o} ON t.i{o} = q{o}.idx" for o in others)
            term = lambda r: " * ".join(["t.x", *[f"q{o}.a{r}" for o in others]])
            parts.append(f"m{own} AS MATERIALIZED (SELECT t.i{m} AS idx, sum({term(0)}) AS m0, sum({term(1)}) AS m1 FROM t {joins} GROUP BY 1)")
            prod = lambda g: " * ".join(f"h{o}.{g}" for o in others)
            tables = ", ".join(f"g{o}_{version[o]} h{o}" for o in others)
            parts.append(f"v{own} AS (SELECT {prod('g00')} AS v00, {prod('g01')} AS v01, {prod('g11')} AS v11 FROM {tables})")
            parts.append(f"u{own} AS MATERIALIZED (SELECT idx, (m0 * v11 - m1 * v01) / (v00 * v11 - v01 * v01) AS b0, (m1 * v00 - m0 * v01) / (v00 * v11 - v01 * v01) AS b1, m0, m1 FROM m{own}, v{own})")
            parts.append(f"l{own} AS MATERIALIZED (SELECT sqrt(sum(b0 * b0)) AS l0, sqrt(sum(b1 * b1)) AS l1, sum(m0 * b0 + m1 * b1) AS inn FROM u{own})")
            parts.append(f"f{own} AS MATERIALIZED (SELECT idx, b0 / l0 AS a0, b1 / l1 AS a1 FROM u{own}, l{own})")
            parts.append(f"g{own} AS MATERIALIZED (SELECT sum(a0 * a0) AS g00, sum(a0 * a1) AS g01, sum(a1 * a1) AS g11 FROM f{own})")
            version[m] = k
        mixed = " * ".join(f"k{m}.g01" for m in range(n))
        same = lambda g: " * ".join(f"k{m}.{g}" for m in range(n))
        grams = ", ".join(f"g{m}_{k} k{m}" for m in range(n))
        model = f"l0 * l0 * {same('g00')} + 2 * l0 * l1 * {mixed} + l1 * l1 * {same('g11')}"
        results.append(f"SELECT {k} AS sweep, {r6('l0')} AS lambda0, {r6('l1')} AS lambda1, {r6(f'1 - sqrt(nn - 2 * inn + {model}) / sqrt(nn)')} AS fit FROM l{n - 1}_{k}, {grams}, nn")
    body = f"{tensor(name)}, {', '.join(parts)} "
    if what == "factors":
        rows = " UNION ALL ".join(f"SELECT {m} AS mode, idx, {r6('a0')} AS a0, {r6('a1')} AS a1 FROM f{m}_{sweeps}" for m in range(n))
        return body + rows
    if what == "history":
        return body + " UNION ALL ".join(results)
    return body + f"SELECT lambda0, lambda1, fit FROM ({results[-1]})"
