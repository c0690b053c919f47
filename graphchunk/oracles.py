"""SQL texts for DuckDB that compute what the library's queries compute, written in another way (window ranks, unrolled steps)."""

from __future__ import annotations

from .functions.mix import P, mix_np, mix_sql

WORDS = r"(SELECT DISTINCT doc_id, unnest(regexp_split_to_array(lower(text), '[^\p{L}]+')) AS word FROM documents)"


def _docword(least: int, most: int | None) -> str:
    bound = f">= {least}" if most is None else f"BETWEEN {least} AND {most}"
    return f"""SELECT 2 * doc_id AS a, 2 * (id - 1) + 1 AS b FROM
      (SELECT doc_id, word, dense_rank() OVER (ORDER BY word) AS id FROM {WORDS} WHERE length(word) >= 2)
      JOIN (SELECT word FROM {WORDS} WHERE length(word) >= 2 GROUP BY word HAVING count(*) {bound}) USING (word)"""


HREFS = """(SELECT DISTINCT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages)"""
SALES = "(SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
LINES = r"(SELECT DISTINCT doc_id, trim(x) AS l FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x FROM documents) WHERE length(trim(x)) >= 20)"


def _copart(orders: int) -> str:
    i = "(SELECT DISTINCT l_orderkey, l_partkey FROM lineitem)"
    return f"SELECT x.l_partkey AS a, y.l_partkey AS b FROM {i} x JOIN {i} y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey GROUP BY ALL HAVING count(*) >= {orders}"


def _planted(mu: float = 0.25, stubs: int = 12) -> str:
    return f"""WITH drawn AS (SELECT c_custkey, c_nationkey, ((c_custkey * 7919 + s * 104729 + 12345) % 1000003) * 48271 % {P} AS h FROM customer, range({stubs}) t(s)),
      members AS (SELECT c_nationkey, c_custkey AS m, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) - 1 AS spot, count(*) OVER (PARTITION BY c_nationkey) AS size FROM customer),
      everyone AS (SELECT c_custkey AS m, row_number() OVER (ORDER BY c_custkey) - 1 AS pos, count(*) OVER () AS n FROM customer)
      SELECT c_custkey AS a, m AS b FROM drawn JOIN members USING (c_nationkey) WHERE h % 100 < {round(100 * (1 - mu))} AND (h // 100) % size = spot
      UNION ALL SELECT c_custkey, m FROM drawn JOIN everyone ON (h // 100) % n = pos WHERE h % 100 >= {round(100 * (1 - mu))}"""


def _bench(width: int = 8) -> str:
    def grams(table: str, key: str) -> str:
        w = r"list_filter(regexp_split_to_array(lower(text), '[^\p{L}]+'), lambda x: x <> '')"
        return f"(SELECT DISTINCT k, array_to_string(w[i : i + {width - 1}], ' ') AS g FROM (SELECT k, w, unnest(range(1, len(w) - {width} + 2)) AS i FROM (SELECT {key} AS k, {w} AS w FROM {table}) WHERE len(w) >= {width}))"

    return f"SELECT 2 * d.k AS a, 2 * b.k + 1 AS b FROM {grams('documents', 'doc_id')} d JOIN {grams('benchmark', 'item_id')} b USING (g)"


PAIRS = {
    "planted": _planted(),
    "docword": _docword(2, 200),
    "docword_all": _docword(1, None),
    "sharedline": f"SELECT x.doc_id AS a, y.doc_id AS b FROM {LINES} x JOIN {LINES} y ON x.l = y.l AND x.doc_id < y.doc_id",
    "links": f"SELECT 2 * page_id AS a, 2 * dense_rank() OVER (ORDER BY href) - 1 AS b FROM {HREFS}",
    "hosts": f"SELECT 2 * dense_rank() OVER (ORDER BY host) - 2 AS a, 2 * dense_rank() OVER (ORDER BY href) - 1 AS b FROM {HREFS}",
    "copart": _copart(1),
    "copart2": _copart(2),
    "custsupp": f"SELECT 2 * o_custkey AS a, 2 * l_suppkey + 1 AS b FROM {SALES}",
    "custpart": f"SELECT 2 * o_custkey AS a, 2 * l_partkey + 1 AS b FROM {SALES}",
    "partsupp": "SELECT 2 * l_partkey AS a, 2 * l_suppkey + 1 AS b FROM lineitem",
    "orderpart": "SELECT 2 * l_orderkey AS a, 2 * l_partkey + 1 AS b FROM lineitem",
    "knn": """SELECT a, b FROM (SELECT a, b, row_number() OVER (PARTITION BY a ORDER BY c DESC, b) AS k FROM (
        SELECT p.vec_id AS a, q.vec_id AS b, round(list_inner_product(p.e, q.e) / sqrt(list_inner_product(p.e, p.e) * list_inner_product(q.e, q.e)), 9) AS c
        FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings) p, (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings) q WHERE p.vec_id <> q.vec_id)) WHERE k <= 10""",
    "users": "SELECT user_id AS a, lag(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS b FROM events",
    "userkey": """SELECT 2 * user_id AS a, 2 * dense_rank() OVER (ORDER BY key) - 1 AS b FROM (SELECT user_id, concat_ws('|', event_type, json_extract_string(props, '$.k')) AS key FROM events)""",
    "turns": "SELECT conv_id * 100 + turn AS a, lead(conv_id * 100 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations",
    "bench": _bench(),
}


def edges(name: str) -> str:
    """SELECT of (src, dst, w)."""
    if name == "nations":
        return f"""WITH t AS (SELECT least(c_nationkey, s_nationkey)::BIGINT AS a, greatest(c_nationkey, s_nationkey)::BIGINT AS b FROM {SALES} JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey),
          one AS (SELECT a, b, CAST(count(*) AS DOUBLE) AS w FROM t GROUP BY a, b) SELECT a AS src, b AS dst, w FROM one UNION ALL SELECT b, a, w FROM one"""
    return f"""WITH one AS (SELECT DISTINCT least(a, b)::BIGINT AS a, greatest(a, b)::BIGINT AS b FROM ({PAIRS[name]}) WHERE a IS NOT NULL AND b IS NOT NULL AND a <> b)
      SELECT a AS src, b AS dst, CAST(1 AS DOUBLE) AS w FROM one UNION ALL SELECT b, a, CAST(1 AS DOUBLE) FROM one"""


def graph(name: str) -> str:
    """Leading CTEs E (src, dst, w) and V (v, deg)."""
    return f"WITH E AS MATERIALIZED ({edges(name)}), V AS MATERIALIZED (SELECT src AS v, count(*) AS deg FROM E GROUP BY src)"


def profile(name: str) -> str:
    return f"""{graph(name)} SELECT count(*) AS n, CAST(sum(deg) / 2 AS BIGINT) AS m, round(sum(deg) / 2.0 / count(*), 6) AS m_over_n, round(sum(deg) / count(*), 6) AS avg_degree,
      max(deg) AS max_degree, round(quantile_cont(deg, 0.5), 6) AS median_degree, round(max(deg) / quantile_cont(deg, 0.5), 6) AS skew FROM V"""


def chunk_of(strategy: str, chunks: int, seed: int = 0) -> str:
    """SELECT of (v, chunk) from V."""
    if strategy == "vertex_block":
        return f"SELECT v, CAST((row_number() OVER (ORDER BY v) - 1) * {chunks} // count(*) OVER () AS INTEGER) AS chunk FROM V"
    if strategy == "edge_block":
        return f"SELECT v, CAST(least((sum(deg) OVER (ORDER BY v ROWS UNBOUNDED PRECEDING) - deg) * {chunks} // sum(deg) OVER (), {chunks - 1}) AS INTEGER) AS chunk FROM V"
    return f"SELECT v, CAST({mix_sql('v', seed)} % {chunks} AS INTEGER) AS chunk FROM V"


def vote(state: str, where: str, step: int, seed: int, tie: str = "keep_hash", factor: str = "1") -> str:
    """SELECT of the next state (v, chunk, label): vertices for which ``where`` (over v and chunk) holds take the winning label.

    ``factor`` scales a vote by its label's number of vertices, ``z.size``.
    """
    own = "CASE WHEN c.label = o.label THEN 0 ELSE 1 END, "
    order = {"keep_hash": own + mix_sql("c.label", "c.draw"), "redraw": mix_sql("c.label", "c.draw"), "keep_min": own + "c.label", "keep_max": own + "-c.label"}[tie]
    sizes = f"JOIN (SELECT label, count(*) AS size FROM {state} GROUP BY label) z ON z.label = n.label" if factor != "1" else ""
    return f"""SELECT s.v, s.chunk, coalesce(x.label, s.label) AS label FROM {state} s LEFT JOIN (
        SELECT v, label FROM (SELECT c.v, c.label, row_number() OVER (PARTITION BY c.v ORDER BY c.cnt DESC, {order}, c.label) AS place
          FROM (SELECT src AS v, n.label, sum(w * {factor}) AS cnt, {mix_sql('src', step * 7919 + seed)} AS draw FROM E JOIN {state} n ON n.v = dst {sizes} JOIN {state} m ON m.v = src WHERE {where} GROUP BY src, n.label) c
          JOIN {state} o ON o.v = c.v) WHERE place = 1) x ON x.v = s.v"""


def in_batch(b: int, batches: int, step: int, seed: int, v: str = "m.v") -> str:
    return f"{mix_sql(v, step * 1009 + seed)} % {batches} = {b}"


def propagation(name: str, strategy: str, chunks: int, cap: int, sweeps: int, batches: int, seed: int = 0, schedule: str = "sequential", where: str | None = None, start: str = "v", tie: str = "keep_hash", factor: str = "1", fixed: str | None = None, hubs: str | None = None) -> str:
    """The whole run, unrolled; a chunk that has settled early repeats itself, which changes nothing."""
    placed = chunk_of(strategy, chunks, seed)
    if hubs:
        placed = f"SELECT v, CASE WHEN {hubs} THEN -1 ELSE chunk END AS chunk FROM ({placed}) JOIN V USING (v)"
    ctes = [f"C AS MATERIALIZED ({placed})", f"S0 AS MATERIALIZED (SELECT v, chunk, {start} AS label FROM C)"]
    now, n = "S0", 0

    def add(sql: str) -> str:
        nonlocal n
        n += 1
        ctes.append(f"S{n} AS MATERIALIZED ({sql})")
        return f"S{n}"

    def halves(sweep: int) -> list[list[int]]:
        if schedule != "concurrent":
            return [list(range(chunks))]
        return [[c for c in range(chunks) if mix_np(c, sweep + 1) % 2 == side] for side in (0, 1)]

    for sweep, chosen in ((s, h) for s in range(sweeps) for h in halves(s)):
        frozen, done = now, []
        for chunk in chosen:
            if schedule == "concurrent":
                now = frozen
            for k in range(cap):
                step = (sweep * chunks + chunk) * cap + k
                for b in range(batches):
                    active = f"(m.chunk = {chunk} OR m.chunk = -1)" if hubs else f"m.chunk = {chunk}"
                    if fixed:
                        active += f" AND NOT ({fixed})"
                    if where == "sides":
                        active += f" AND m.v % 2 = {b}"
                    elif batches > 1:
                        active += " AND " + in_batch(b, batches, step, seed)
                    now = add(vote(now, active, step, seed, tie, factor))
            done.append((chunk, now))
        if schedule == "concurrent" and done:
            idle = f" UNION ALL SELECT * FROM {frozen} WHERE chunk NOT IN ({', '.join(str(c) for c in chosen)})"
            now = add(" UNION ALL ".join(f"SELECT * FROM {s} WHERE chunk = {c}" for c, s in done) + idle)
    return f"{graph(name)}, {', '.join(ctes)} SELECT v, label FROM {now}"


TRUTH = "T AS (SELECT c_custkey AS v, c_nationkey AS label FROM customer)"
OTHER = "O AS (SELECT c_custkey AS v, c_custkey % 25 AS label FROM customer)"
SUMS = "M AS (SELECT t.label, count(*) AS size FROM T t GROUP BY t.label), I AS (SELECT a.label, sum(CASE WHEN a.label = b.label THEN w ELSE 0 END) AS inside, sum(w) AS volume FROM E JOIN T a ON a.v = src JOIN T b ON b.v = dst GROUP BY a.label)"

QUALITY = {
    "modularity": f"{graph('planted')}, {TRUTH}, {SUMS} SELECT round(sum(inside) / sum(volume) - sum(volume * volume) / (sum(volume) * sum(volume)), 6) AS q, count(*) AS communities FROM M LEFT JOIN I USING (label)",
    "mixing": f"{graph('planted')}, {TRUTH} SELECT round(avg(CASE WHEN a.label <> b.label THEN 1.0 ELSE 0.0 END), 6) AS mu FROM E JOIN T a ON a.v = src JOIN T b ON b.v = dst",
    "conductance": f"{graph('planted')}, {TRUTH}, {SUMS} SELECT CAST(label AS BIGINT) AS label, round((volume - inside) / least(volume, (SELECT sum(volume) FROM I) - volume), 6) AS conductance FROM I",
    "community_profile": f"{graph('planted')}, {TRUTH}, {SUMS} SELECT count(*) AS communities, max(size) AS largest, median(size) AS median_size, round(sum(inside) / (sum(volume) - sum(inside)), 6) AS inner_per_outer FROM M LEFT JOIN I USING (label)",
    "nmi": f"""WITH {TRUTH}, {OTHER}, J AS (SELECT t.label AS x, o.label AS y, count(*)::DOUBLE AS n FROM T t JOIN O o USING (v) GROUP BY ALL), N AS (SELECT sum(n) AS n FROM J),
      X AS (SELECT x, sum(n) AS n FROM J GROUP BY x), Y AS (SELECT y, sum(n) AS n FROM J GROUP BY y),
      MI AS (SELECT sum(J.n / N.n * ln(J.n * N.n / (X.n * Y.n))) AS mi FROM J JOIN X USING (x) JOIN Y USING (y), N),
      HX AS (SELECT -sum(X.n / N.n * ln(X.n / N.n)) AS h FROM X, N), HY AS (SELECT -sum(Y.n / N.n * ln(Y.n / N.n)) AS h FROM Y, N)
      SELECT round(mi / ((HX.h + HY.h) / 2), 6) AS nmi FROM MI, HX, HY""",
    "rand_index": f"""WITH {TRUTH}, {OTHER}, A AS (SELECT t.label AS x, o.label AS y FROM T t JOIN O o USING (v)),
      S AS (SELECT (SELECT sum(n * (n - 1) / 2.0) FROM (SELECT count(*) AS n FROM A GROUP BY x, y)) AS together, (SELECT sum(n * (n - 1) / 2.0) FROM (SELECT count(*) AS n FROM A GROUP BY x)) AS f,
        (SELECT sum(n * (n - 1) / 2.0) FROM (SELECT count(*) AS n FROM A GROUP BY y)) AS g, (SELECT count(*) * (count(*) - 1) / 2.0 FROM A) AS p)
      SELECT round((p + 2 * together - f - g) / p, 6) AS rand, round((together - f * g / p) / ((f + g) / 2 - f * g / p), 6) AS adjusted_rand FROM S""",
}


def chunk_report(name: str, strategy: str, chunks: int) -> str:
    return f"""{graph(name)}, C AS MATERIALIZED ({chunk_of(strategy, chunks)}), X AS MATERIALIZED (SELECT a.chunk, b.chunk AS other, dst FROM E JOIN C a ON a.v = src JOIN C b ON b.v = dst)
      SELECT chunk, n_vertices, load, coalesce(cut, 0) AS cut, coalesce(halo, 0) AS halo FROM (SELECT chunk, count(*) AS n_vertices, CAST(sum(deg) AS BIGINT) AS load FROM C JOIN V USING (v) GROUP BY chunk)
      LEFT JOIN (SELECT chunk, count(*) AS cut, count(DISTINCT dst) AS halo FROM X WHERE chunk <> other GROUP BY chunk) USING (chunk)"""


def pagerank(name: str, iterations: int, damping: float = 0.85) -> str:
    ctes = ["R0 AS MATERIALIZED (SELECT v, CAST(1 AS DOUBLE) / (SELECT count(*) FROM V) AS r FROM V)"]
    for i in range(iterations):
        ctes.append(f"R{i + 1} AS MATERIALIZED (SELECT src AS v, {1 - damping} / (SELECT count(*) FROM V) + {damping} * sum(r / deg) AS r FROM E JOIN R{i} ON R{i}.v = dst JOIN V ON V.v = dst GROUP BY src)")
    return f"{graph(name)}, {', '.join(ctes)} SELECT v, round(r, 9) AS value FROM R{iterations}"


def pagerank_chunked(name: str, iterations: int, chunks: int, damping: float = 0.85) -> str:
    """Chunk after chunk, each seeing the ranks of those before."""
    ctes = [f"C AS MATERIALIZED ({chunk_of('edge_block', chunks)})", "R0 AS MATERIALIZED (SELECT v, chunk, CAST(1 AS DOUBLE) / (SELECT count(*) FROM V) AS r FROM C)"]
    n = 0
    for _ in range(iterations):
        for c in range(chunks):
            ctes.append(f"""R{n + 1} AS MATERIALIZED (SELECT o.v, o.chunk, CASE WHEN o.chunk = {c} THEN {1 - damping} / (SELECT count(*) FROM V) + {damping} * m.r ELSE o.r END AS r
              FROM R{n} o JOIN (SELECT src AS v, sum(r / deg) AS r FROM E JOIN R{n} ON R{n}.v = dst JOIN V ON V.v = dst GROUP BY src) m ON m.v = o.v)""")
            n += 1
    return f"{graph(name)}, {', '.join(ctes)} SELECT v, round(r, 9) AS value FROM R{n}"


def history(name: str, memory: int, passes: int, seed: int = 0) -> str:
    """Votes over the last labels of each neighbour."""
    ctes = ["H0 AS MATERIALIZED (SELECT v, v AS label, [v] AS labels FROM V)"]
    for i in range(passes):
        ctes.append(f"""H{i + 1} AS MATERIALIZED (SELECT h.v, x.label, list_slice(list_append(h.labels, x.label), -{memory}, -1) AS labels FROM H{i} h JOIN (
          SELECT v, label, row_number() OVER (PARTITION BY v ORDER BY cnt DESC, kept, {mix_sql('label', 'draw')}, label) AS place FROM (
            SELECT c.v, c.label, cnt, CASE WHEN c.label = o.label THEN 0 ELSE 1 END AS kept, {mix_sql('c.v', i * 7919 + seed)} AS draw FROM (
              SELECT src AS v, m.label, sum(w) AS cnt FROM E JOIN (SELECT v, unnest(labels) AS label FROM H{i}) m ON m.v = dst GROUP BY src, m.label) c JOIN H{i} o ON o.v = c.v)) x ON x.v = h.v AND x.place = 1)""")
    return f"{graph(name)}, {', '.join(ctes)} SELECT v, label FROM H{passes}"


def overlapping(name: str, most: int, passes: int) -> str:
    """Shares of several labels per vertex."""
    ctes = ["B0 AS MATERIALIZED (SELECT v, v AS label, CAST(1 AS DOUBLE) AS share FROM V)"]
    for i in range(passes):
        ctes.append(f"""B{i + 1} AS MATERIALIZED (SELECT v, label, share / sum(share) OVER (PARTITION BY v) AS share FROM (
          SELECT v, label, share, row_number() OVER (PARTITION BY v ORDER BY share DESC, label) AS place FROM (
            SELECT v, label, round(s / sum(s) OVER (PARTITION BY v), 9) AS share FROM (SELECT src AS v, label, sum(w * share) AS s FROM E JOIN B{i} b ON b.v = dst GROUP BY src, label)))
          WHERE place = 1 OR (place <= {most} AND share >= {1.0 / most}))""")
    return f"{graph(name)}, {', '.join(ctes)} SELECT v, label, round(share, 6) AS share FROM B{passes}"


def min_chunks(name: str, budget: int, most: int) -> str:
    """The least number of chunks, of those up to ``most``, whose heaviest one fits; all numbers are tried."""
    blocks = {"vertex_block": ("(row_number() OVER (ORDER BY v) - 1)", "(SELECT count(*) FROM V)"), "edge_block": ("(sum(deg) OVER (ORDER BY v ROWS UNBOUNDED PRECEDING) - deg)", "(SELECT sum(deg) FROM V)")}
    parts = []
    for strategy, (before, whole) in blocks.items():
        parts.append(f"""SELECT '{strategy}' AS partition, chunks, heaviest, need FROM (SELECT chunks, load AS heaviest, 4 * (SELECT count(*) FROM V) + 8 * (nv + 1) + 4 * load AS need FROM (
          SELECT chunks, chunk, count(*) AS nv, sum(deg) AS load, row_number() OVER (PARTITION BY chunks ORDER BY sum(deg) DESC, count(*) DESC) AS place FROM (
            SELECT deg, c.chunks, least(b * c.chunks // {whole}, c.chunks - 1) AS chunk FROM (SELECT deg, {before} AS b FROM V) CROSS JOIN (SELECT unnest(range(1, {most + 1})) AS chunks) c) GROUP BY chunks, chunk) WHERE place = 1)""")
    return f"""{graph(name)}, T AS ({' UNION ALL '.join(parts)}), F AS (SELECT *, need <= {budget} AS fits FROM T), G AS (SELECT *, row_number() OVER (PARTITION BY partition ORDER BY fits DESC, CASE WHEN fits THEN chunks ELSE -chunks END) AS place FROM F)
      SELECT partition, CAST(chunks AS INTEGER) AS chunks, CAST(heaviest AS BIGINT) AS heaviest, CAST(need AS BIGINT) AS fast_bytes, fits FROM G WHERE place = 1"""


def coreness(name: str, steps: int = 24) -> str:
    ctes = ["K0 AS MATERIALIZED (SELECT v, deg AS k FROM V)"]
    for i in range(steps):
        ctes.append(f"K{i + 1} AS MATERIALIZED (SELECT v, max(least(k, place)) AS k FROM (SELECT src AS v, k, row_number() OVER (PARTITION BY src ORDER BY k DESC) AS place FROM E JOIN K{i} ON K{i}.v = dst) GROUP BY v)")
    return f"{graph(name)}, {', '.join(ctes)} SELECT v, CAST(k AS BIGINT) AS value FROM K{steps}"


def components(name: str) -> str:
    return f"WITH RECURSIVE E AS MATERIALIZED ({edges(name)}), R AS (SELECT DISTINCT src AS v, src AS r FROM E UNION SELECT dst, r FROM R JOIN E ON src = v WHERE dst > r OR dst < r) SELECT v, min(r) AS label FROM R GROUP BY v"


def bfs(name: str, source: str) -> str:
    return f"WITH RECURSIVE E AS MATERIALIZED ({edges(name)}), R AS (SELECT ({source}) AS v, 0 AS depth UNION SELECT dst, depth + 1 FROM R JOIN E ON src = v WHERE depth < 40) SELECT v, CAST(min(depth) AS BIGINT) AS depth FROM R GROUP BY v"
