"""DuckDB SQL of the shared building blocks: collections, workload, dictionaries, decomposition, damage and loss."""

from __future__ import annotations

from fuzzygram.sources.workload import INCREMENT, MODULUS, MULTIPLIER

SENTENCES = """sentences AS (SELECT doc_id * 100000 + i AS sid, trim(p) AS s FROM (SELECT doc_id, unnest(range(len(ps))) AS i, unnest(ps) AS p FROM (SELECT doc_id, string_split_regex(text, '[.\\n]') AS ps FROM documents))
  WHERE strlen(trim(p)) = length(trim(p)) AND length(trim(p)) BETWEEN 6 AND 207)"""
NAMES = SENTENCES + ", names AS (SELECT sid, regexp_extract(s, '^[A-Za-z]+ [A-Za-z]+ [A-Za-z]+') AS s FROM sentences WHERE regexp_matches(s, '^[A-Za-z]+ [A-Za-z]+ [A-Za-z]+'))"
TITLES = "titles AS (SELECT page_id AS sid, regexp_extract(html, '<title>([^<]*)</title>', 1) AS s FROM pages WHERE strlen(regexp_extract(html, '<title>([^<]*)</title>', 1)) = length(regexp_extract(html, '<title>([^<]*)</title>', 1)) AND regexp_extract(html, '<title>([^<]*)</title>', 1) <> '')"
WORDS = "words AS (SELECT min(doc_id * 10000000 + i) AS sid, s FROM (SELECT doc_id, unnest(range(len(ps))) AS i, unnest(ps) AS s FROM (SELECT doc_id, string_split_regex(lower(text), '[^a-z]+') AS ps FROM documents)) WHERE length(s) >= 4 GROUP BY s)"
CUSTOMERS = "customer_names AS (SELECT c_custkey AS sid, c_name AS s FROM customer WHERE c_name IS NOT NULL)"
PARTS = "part_names AS (SELECT p_partkey AS sid, p_name AS s FROM part WHERE p_name IS NOT NULL)"
SOURCES = {"sentences": SENTENCES, "names": NAMES, "titles": TITLES, "words": WORDS, "customer_names": CUSTOMERS, "part_names": PARTS}


def step(x: str, salt: int) -> str:
    return f"(((({x}) % {MODULUS}) * {MULTIPLIER} + {INCREMENT + salt}) % {MODULUS})"


def draw(h: str, n: str | int) -> str:
    return f"((({h}) // 1024) % ({n}))"


def workload(coll: str, n: int, k_max: int = 3, seed: int = 1, k_fixed: int | None = None, name: str = "queries") -> str:
    """CTEs ending in ``name`` (qid, q, k, source_sid)."""
    k = str(k_fixed) if k_fixed is not None else f"1 + {draw(step('h', seed + 2), k_max)}"
    out = [
        f"{name}_h AS (SELECT sid, s, {step(step('sid', seed), seed + 1)} AS h FROM {coll})",
        f"{name}_0 AS (SELECT sid AS source_sid, s AS q, h, {k} AS k FROM (SELECT * FROM {name}_h ORDER BY h, sid LIMIT {n}))",
    ]
    edits = k_fixed if k_fixed is not None else k_max
    for e in range(edits):
        salt = seed + 10 * (e + 1)
        out += [
            f"{name}_{e}a AS (SELECT *, {step('h', salt)} AS h1 FROM {name}_{e})",
            f"{name}_{e}b AS (SELECT *, {step('h1', salt + 1)} AS h2 FROM {name}_{e}a)",
            f"{name}_{e}c AS (SELECT *, {step('h2', salt + 2)} AS h3, CASE WHEN length(q) = 0 THEN 0 ELSE {draw('h1', 3)} END AS kind FROM {name}_{e}b)",
            f"{name}_{e}d AS (SELECT *, {draw('h2', 'length(q) + CASE WHEN kind = 0 THEN 1 ELSE 0 END')} AS spot FROM {name}_{e}c)",
            f"{name}_{e + 1} AS (SELECT source_sid, k, CASE WHEN k > {e} THEN substr(q, 1, spot) || CASE WHEN kind = 1 THEN '' ELSE chr(CAST(97 + {draw('h3', 26)} AS INTEGER)) END || substr(q, spot + CASE WHEN kind = 0 THEN 1 ELSE 2 END) ELSE q END AS q, CASE WHEN k > {e} THEN h3 ELSE h END AS h FROM {name}_{e}d)",
        ]
    return ", ".join([*out, f"{name} AS (SELECT source_sid AS qid, q, CAST(k AS INTEGER) AS k, source_sid FROM {name}_{edits})"])


def places(name: str, table: str, key: str, text: str, q: int) -> str:
    """(key, pos, gram) of all grams of one length."""
    return f"{name} AS (SELECT {key}, i AS pos, substr({text}, i, {q}) AS gram, length({text}) AS slen FROM (SELECT *, unnest(range(1, length({text}) - {q} + 2)) AS i FROM {table} WHERE length({text}) >= {q}))"


def frequent_dictionary(coll: str, q_min: int, q_max: int, least: int) -> str:
    """``dict`` (gram): grams longer than q_min that occur at least so often, and ``pfx``, ``sfx``."""
    parts = [f"SELECT substr(s, i, {q}) AS gram FROM (SELECT s, unnest(range(1, length(s) - {q} + 2)) AS i FROM {coll} WHERE length(s) >= {q}) GROUP BY 1 HAVING count(*) >= {least}" for q in range(q_min + 1, q_max + 1)]
    return f"dict AS ({' UNION ALL '.join(parts)}), pfx AS (SELECT DISTINCT substr(gram, 1, n) AS p FROM (SELECT gram, unnest(range(1, length(gram))) AS n FROM dict)), sfx AS (SELECT DISTINCT substr(gram, n + 1) AS p FROM (SELECT gram, unnest(range(1, length(gram))) AS n FROM dict))"


def decomposed(name: str, table: str, key: str, text: str, q_min: int, q_max: int) -> str:
    """(key, pos, gram, slen): variable-length grams of a table's strings under ``dict``."""
    return f"""{name}_t AS (SELECT {key}, length({text}) AS slen, i AS pos, n, substr({text}, i, n) AS gram FROM (SELECT *, unnest(range({q_min}, {q_max + 1})) AS n FROM (SELECT *, unnest(range(1, length({text}) - {q_min} + 2)) AS i FROM {table} WHERE length({text}) >= {q_min})) WHERE i + n - 1 <= length({text})),
{name}_l AS (SELECT {key}, slen, pos, max_by(gram, n) AS gram, max(n) AS n FROM {name}_t WHERE n = {q_min} OR gram IN (SELECT gram FROM dict) GROUP BY {key}, slen, pos),
{name} AS (SELECT {key}, pos, gram, slen FROM (SELECT *, coalesce(max(pos + n - 1) OVER (PARTITION BY {key} ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS reach FROM {name}_l) WHERE pos + n - 1 > reach)"""


def damages(name: str, grams: str, table: str, key: str, text: str, q_max: int, sides: str = "both") -> str:
    """``name`` (key, i, b, r), what is hit ``name_g`` (key, i, pos, gram, hit) and losses ``name_loss`` (key, topk1..3, dp1..3, n_grams) from decomposed ``grams``."""
    at = f"SELECT *, unnest(range(1, length({text}) + 1)) AS i FROM {table}"
    return f"""{name}_p AS ({at}),
{name}_lo AS (SELECT {key}, i, min(i - n) AS lo FROM (SELECT *, unnest(range(1, {q_max})) AS n FROM {name}_p) WHERE i - n >= 1 AND substr({text}, i - n, n) IN (SELECT p FROM pfx) GROUP BY {key}, i),
{name}_hi AS (SELECT {key}, i, max(i + n) AS hi FROM (SELECT *, unnest(range(1, {q_max})) AS n FROM {name}_p) WHERE i + n <= length({text}) AND substr({text}, i + 1, n) IN (SELECT p FROM sfx) GROUP BY {key}, i),
{name}_s AS (SELECT p.{key}, p.i, coalesce(lo, p.i) AS lo, {"coalesce(hi, p.i)" if sides == "both" else "p.i"} AS hi FROM {name}_p p LEFT JOIN {name}_lo l ON l.{key} = p.{key} AND l.i = p.i LEFT JOIN {name}_hi h ON h.{key} = p.{key} AND h.i = p.i),
{name}_g AS (SELECT s.{key}, s.i, g.pos, g.gram, (g.pos <= s.i AND s.i <= g.pos + length(g.gram) - 1) OR (s.lo <= g.pos AND g.pos + length(g.gram) - 1 < s.i) OR (s.i < g.pos AND g.pos + length(g.gram) - 1 <= s.hi) AS hit FROM {name}_s s LEFT JOIN {grams} g ON g.{key} = s.{key}),
{name} AS (SELECT {key}, i, count(CASE WHEN hit THEN 1 END) AS b, coalesce(max(CASE WHEN NOT hit AND pos < i THEN pos END), 0) AS r FROM {name}_g GROUP BY {key}, i),
{name}_1 AS (SELECT *, max(b) OVER w AS w1, row_number() OVER (PARTITION BY {key} ORDER BY b DESC, i) AS rn FROM {name} WINDOW w AS (PARTITION BY {key} ORDER BY i)),
{name}_2 AS (SELECT a.*, max(a.b + coalesce(x.w1, 0)) OVER (PARTITION BY a.{key} ORDER BY a.i) AS w2 FROM {name}_1 a LEFT JOIN {name}_1 x ON x.{key} = a.{key} AND x.i = a.r),
{name}_3 AS (SELECT a.*, max(a.b + coalesce(x.w2, 0)) OVER (PARTITION BY a.{key} ORDER BY a.i) AS w3 FROM {name}_2 a LEFT JOIN {name}_2 x ON x.{key} = a.{key} AND x.i = a.r),
{name}_loss AS (SELECT t.{key}, coalesce(max(w1), 0) AS dp1, coalesce(max(w2), 0) AS dp2, coalesce(max(w3), 0) AS dp3, coalesce(sum(b) FILTER (rn <= 1), 0) AS topk1, coalesce(sum(b) FILTER (rn <= 2), 0) AS topk2, coalesce(sum(b) FILTER (rn <= 3), 0) AS topk3, coalesce(max(n), 0) AS n_grams
  FROM {table} t LEFT JOIN {name}_3 d ON d.{key} = t.{key} LEFT JOIN (SELECT {key}, count(*) AS n FROM {grams} GROUP BY {key}) c ON c.{key} = t.{key} GROUP BY t.{key})"""


def answers(coll: str, queries: str = "queries") -> str:
    """Every pair within the query's distance, by brute force."""
    return f"SELECT qid, sid, dist FROM (SELECT q.qid, t.sid, CAST(levenshtein(q.q, t.s) AS INTEGER) AS dist, q.k FROM {queries} q JOIN {coll} t ON abs(length(q.q) - length(t.s)) <= q.k) WHERE dist <= k"


def edited(coll: str, copy: int, copies: int, seed: int = 9) -> str:
    """(sid, s): one edited version of every string of a collection."""
    h0, salt = step(step("sid", seed + 100 * copy), seed + 100 * copy + 1), seed
    return f"""SELECT sid * {copies + 1} + {copy} AS sid, substr(s, 1, spot) || CASE WHEN kind = 1 THEN '' ELSE chr(CAST(97 + {draw('h3', 26)} AS INTEGER)) END || substr(s, spot + CASE WHEN kind = 0 THEN 1 ELSE 2 END) AS s
FROM (SELECT *, {draw('h2', 'length(s) + CASE WHEN kind = 0 THEN 1 ELSE 0 END')} AS spot FROM (SELECT *, {step('h2', salt + 2)} AS h3, CASE WHEN length(s) = 0 THEN 0 ELSE {draw('h1', 3)} END AS kind
FROM (SELECT *, {step('h1', salt + 1)} AS h2 FROM (SELECT *, {step('h0', salt)} AS h1 FROM (SELECT sid, s, {h0} AS h0 FROM {coll})))))"""


def level_trace(coll: str, workload_name: str, q_min: int, levels: int, ratio: float, seed: int = 3) -> str:
    """CTEs of the level builder with list savings: ``trace`` (level, g, g1, g2, c_size, l1_size, l2_size, p2, p3, p4, gain, accepted) and ``listed`` (gram)."""
    drawn = f"{step(step('sid', seed), seed + 1)} < {int(ratio * 2147483648)}" if ratio < 1 else "true"
    out = [f"smp AS (SELECT sid, s FROM {coll} WHERE {drawn})", f"spots0 AS (SELECT sid, i AS pos, substr(s, i, {q_min}) AS gram FROM (SELECT *, unnest(range(1, length(s) - {q_min} + 2)) AS i FROM smp WHERE length(s) >= {q_min}))", "dict0 AS (SELECT gram FROM spots0 WHERE false)"]
    for v in range(levels):
        n = q_min + v
        under = lambda text, v=v: text.replace("FROM dict)", f"FROM dict{v})")
        suffix = " ".join(f"WHEN right(g, {m}) IN (SELECT gram FROM dict{v}) THEN right(g, {m})" for m in range(n, q_min, -1))
        g2 = f"CASE {suffix} ELSE right(g, {q_min}) END" if suffix else f"right(g, {q_min})"
        gain = lambda a, b, v=v: f"(SELECT h FROM lh{v}) * (p2 * c_size + p3 * ({a} + {b} - c_size) + p4 * 2 * c_size) / CAST({ratio} AS DOUBLE)"
        out += [
            under(decomposed(f"loc{v}", "smp", "sid", "s", q_min, n)), under(decomposed(f"qgr{v}", workload_name, "qid", "q", q_min, n)),
            f"lst{v} AS (SELECT gram, count(*) AS n FROM loc{v} GROUP BY gram)", f"lh{v} AS (SELECT log2(greatest((SELECT count(*) FROM qgr{v}) / CAST((SELECT count(*) FROM {workload_name}) AS DOUBLE), 2.0)) AS h)",
            f"grown{v} AS (SELECT substr(s, pos, {n + 1}) AS g, gram AS g1, sid, pos FROM spots{v} JOIN smp USING (sid) WHERE pos + {n} <= length(s))",
            f"named{v} AS (SELECT g, g1, {g2} AS g2, count(*) AS c_size FROM grown{v} GROUP BY g, g1)",
            f"own{v} AS (SELECT g, qid, i AS pos FROM (SELECT qid, i, substr(q, i, {n + 1}) AS g FROM (SELECT *, unnest(range(1, length(q) - {n} + 1)) AS i FROM {workload_name} WHERE length(q) > {n})) JOIN named{v} USING (g))",
            f"heads{v} AS (SELECT g, x.qid, x.pos FROM named{v} c JOIN qgr{v} x ON x.gram = c.g1 ANTI JOIN own{v} o USING (g, qid, pos))",
            f"tails{v} AS (SELECT g, qid, pos FROM (SELECT c.g, x.qid, x.pos - length(c.g) + length(c.g2) AS pos FROM named{v} c JOIN qgr{v} x ON x.gram = c.g2 WHERE c.g1 <> c.g2) ANTI JOIN own{v} o USING (g, qid, pos))",
            f"per{v} AS (SELECT g, qid, sum(n) AS n, sum(a) AS a, sum(b) AS b FROM (SELECT g, qid, 1 AS n, 0 AS a, 0 AS b FROM own{v} UNION ALL SELECT g, qid, 0, 1, 0 FROM heads{v} UNION ALL SELECT g, qid, 0, 0, 1 FROM tails{v}) GROUP BY g, qid)",
            f"pc{v} AS (SELECT g, CAST(sum(CASE WHEN n = 0 AND a > 0 AND b > 0 THEN 0 ELSE a + b END) AS BIGINT) AS p2, CAST(sum(n) AS BIGINT) AS p3, CAST(sum(CASE WHEN n = 0 AND a > 0 AND b > 0 THEN least(a, b) ELSE 0 END) AS BIGINT) AS p4 FROM per{v} GROUP BY g)",
            f"sized{v} AS (SELECT g, c.g1, c.g2, c_size, coalesce(a.n, 0) AS full1, CASE WHEN c.g1 = c.g2 THEN 0 ELSE coalesce(b.n, 0) END AS full2, coalesce(p2, 0) AS p2, coalesce(p3, 0) AS p3, coalesce(p4, 0) AS p4 FROM named{v} c LEFT JOIN lst{v} a ON a.gram = c.g1 LEFT JOIN lst{v} b ON b.gram = c.g2 LEFT JOIN pc{v} USING (g))",
            f"maybe{v} AS (SELECT *, {gain('full1', 'full2')} > 0 AS maybe FROM sized{v})",
            f"takes{v} AS (SELECT g, x, coalesce(sum(CASE WHEN maybe THEN c_size ELSE 0 END) OVER (PARTITION BY x ORDER BY -full1, g1, -c_size, g ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS taken FROM (SELECT *, unnest(CASE WHEN g1 = g2 THEN [g1] ELSE [g1, g2] END) AS x FROM maybe{v}))",
            f"cut{v} AS (SELECT m.g, m.g1, m.g2, c_size, p2, p3, p4, greatest(0, full1 - coalesce(t1.taken, 0)) AS l1_size, CASE WHEN m.g1 = m.g2 THEN 0 ELSE greatest(0, full2 - coalesce(t2.taken, 0)) END AS l2_size FROM maybe{v} m LEFT JOIN takes{v} t1 ON t1.g = m.g AND t1.x = m.g1 LEFT JOIN takes{v} t2 ON t2.g = m.g AND t2.x = m.g2)",
            f"trace{v} AS (SELECT {v + 1} AS level, *, {gain('l1_size', 'l2_size')} AS gain, {gain('l1_size', 'l2_size')} > 0 AS accepted FROM cut{v})",
            f"dict{v + 1} AS (SELECT gram FROM dict{v} UNION ALL SELECT g FROM trace{v} WHERE accepted)",
            f"spots{v + 1} AS (SELECT g AS gram, sid, pos FROM grown{v} SEMI JOIN (SELECT g FROM trace{v} WHERE accepted) USING (g))",
        ]
    whole = " UNION ALL ".join(f"SELECT level, g, g1, g2, c_size, l1_size, l2_size, p2, p3, p4, gain, accepted FROM trace{v}" for v in range(levels))
    return ", ".join([*out, f"trace AS ({whole})", f"listed AS (SELECT gram FROM dict{levels})"])
