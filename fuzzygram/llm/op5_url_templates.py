"""URL filters: a tree of path templates for each host, built and judged with DataFrame functions only.

1. Segments that are plainly variable get a shape (numbers, hexadecimal ids, names with digits, long slugs). The tree has a level for each segment of the deepest path, ``DEPTH`` at most;
   whatever is deeper than that is the last level's segment, with all its parts.
2. Level by level, a parent with many children turns each rare child into a wildcard, but for those whose labels differ significantly from those of its rare children together.
3. From the last level to the first, templates that differ in one segment are pooled; those whose share of bad labels doesn't differ significantly
   from the pool's are merged into the wildcard branch.
4. A template's purity is its share of good labels, smoothed towards the corpus' share; templates below ``LEAST_PURITY`` are blocked.

Rules (allow or block, for a host with its subdomains and a path prefix) come before the tree; the longest fitting one wins.

Hot hosts: urls are counted by shaped path with map-side combination before any join, and joins against a parent's statistics are salted. Paths that hold a thousandth of all urls
or more, a thousand of them at most, give their verdicts by a broadcast.

Defined results: null urls and urls without ``://`` have empty host and path and share one template; labels of a page that repeat count with the
smallest quality and largest toxicity; pages without a label count for size only; without any label everything is allowed unless a rule blocks it.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stage_table, table

RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
DEPTH = 24  # levels of the tree at most; it has as many as the deepest path, and where that is deeper the last level holds the rest
WIDE, RARE = 20, 20  # children that make a parent wide; a child under 1/RARE of a wide parent's urls is variable
Z = 2.0
WEIGHT = 4.0
LEAST_PURITY = 0.5
SALTS = 16
HOT = 1000  # a path with one part in so many of all urls is hot
#: Shapes in order: pattern of a lower-cased segment, replacement.
SHAPES = ((r"^[0-9]+(\.[a-z]{1,5})?$", "{n}"), (r"^[0-9a-f-]{16,}(\.[a-z]{1,5})?$", "{h}"), (r"^.*[0-9].*$", "{x}"), (r"^.{25,}$", "{w}"))


def levels_of(depth: int) -> list[str]:
    """The columns of a template's segments."""
    return [f"g{i}" for i in range(1, depth + 1)]


def keys_of(depth: int) -> list[str]:
    """The columns of a path's shaped segments."""
    return [f"o{i}" for i in range(1, depth + 1)]


def url_parts(url: Column) -> tuple[Column, Column]:
    """(host, path) of a url column."""
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring({0}, instr({0}, '://') + 3)".format("url")))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def fitting_rule(host: Column, path: Column, rules=RULES) -> Column:
    """(action, rule) of the longest rule that fits, or null."""
    out = F.lit(None).cast("struct<action:string,rule:string>")
    for action, rule_host, prefix in sorted(rules, key=lambda r: (len(r[1] + r[2]), r)):
        fits = ((host == rule_host) | host.endswith("." + rule_host)) & path.startswith(prefix)
        out = F.when(fits, F.struct(F.lit(action).alias("action"), F.lit(rule_host + prefix).alias("rule"))).otherwise(out)
    return out


def shaped(segment: Column) -> Column:
    """A segment with plainly variable parts replaced by their shape."""
    low = F.lower(segment)
    ext = F.regexp_extract(low, r"(\.[a-z]{1,5})$", 1)
    out = low
    for pattern, name in reversed(SHAPES):
        out = F.when(low.rlike(pattern), F.concat(F.lit(name), ext) if name in ("{n}", "{h}") else F.lit(name)).otherwise(out)
    return out


def path_parts(path: Column) -> Column:
    """The segments of a path."""
    return F.filter(F.split(path, "/", -1), lambda s: s != "")


def segments(parts: Column, depth: int) -> list[Column]:
    """The shaped segments as ``depth`` columns, null beyond the path's end; the last one holds all that is deeper, joined."""
    cols = [F.when(F.size(parts) >= i, shaped(F.get(parts, F.lit(i - 1)))) for i in range(1, depth)]
    deeper = F.transform(F.slice(parts, depth, F.greatest(F.size(parts), F.lit(1))), shaped)
    return [*cols, F.when(F.size(parts) >= depth, F.array_join(deeper, "/"))]


def _same(names: list[str]) -> Column:
    return reduce(lambda a, b: a & b, [F.col(f"t.{c}").eqNullSafe(F.col(f"v.{c}")) for c in names])


def agrees(bad: Column, labelled: Column, pool_bad: Column, pool_labelled: Column) -> Column:
    """Whether some labels don't differ significantly from a pool's; one label never does."""
    share = pool_bad / pool_labelled
    return F.when(labelled == 0, True).otherwise(F.abs(bad - labelled * share) <= Z * F.sqrt(labelled * share * (1 - share)) + 1)


def generalise(tree: DataFrame, level: int, levels: list[str]) -> DataFrame:
    """Turn the rare children of wide parents into wildcards at one level, unless their labels tell them from the other rare ones."""
    g, above = levels[level], ["host", *levels[:level]]
    spread = lambda df: df.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    child = tree.where(F.col(g).isNotNull()).groupBy(*above, g).agg(F.sum("n").alias("own"), F.sum("m").cast("double").alias("om"), F.sum("b").cast("double").alias("ob"))
    wide = child.groupBy(*above).agg(F.count("*").alias("kids"), F.sum("own").alias("total")).where(F.col("kids") > WIDE)
    few = child.withColumn("salt", F.pmod(F.xxhash64(g), F.lit(SALTS)).cast("int")).join(spread(wide), [*above, "salt"]).where(F.col("own") * RARE < F.col("total")).select(*above, "salt", g, "om", "ob")
    pool = few.groupBy(*above, "salt").agg(F.sum("om").alias("om"), F.sum("ob").alias("ob")).groupBy(*above).agg(F.sum("om").alias("pm"), F.sum("ob").alias("pb"))
    rare = few.join(spread(pool), [*above, "salt"]).where(agrees(F.col("ob"), F.col("om"), F.col("pb"), F.col("pm"))).select(*above, g, F.lit(True).alias("rare"))
    joined = tree.alias("t").join(rare.alias("v"), _same([*above, g]), "left")
    return joined.select(*(F.when(F.col("rare"), F.lit("*")).otherwise(F.col(f"t.{g}")).alias(g) if c == g else F.col(f"t.{c}") for c in tree.columns))


def merge_similar(tree: DataFrame, level: int, levels: list[str]) -> DataFrame:
    """Merge templates that differ in one segment and whose bad share agrees with their pool's."""
    g, rest = levels[level], ["host", *(c for i, c in enumerate(levels) if i != level)]
    own = tree.where(F.col(g).isNotNull()).groupBy("host", *levels).agg(F.sum("m").cast("double").alias("om"), F.sum("b").cast("double").alias("ob"))
    pool = own.groupBy(*rest).agg(F.count("*").alias("kids"), F.sum("om").alias("pm"), F.sum("ob").alias("pb")).where("kids > 1")
    similar = own.alias("t").join(pool.alias("v"), _same(rest)).where(agrees(F.col("ob"), F.col("om"), F.col("pb"), F.col("pm"))).select("t.host", *(f"t.{c}" for c in levels), F.lit(True).alias("similar"))
    joined = tree.alias("t").join(similar.alias("v"), _same(["host", *levels]), "left")
    return joined.select(*(F.when(F.col("similar"), F.lit("*")).otherwise(F.col(f"t.{g}")).alias(g) if c == g else F.col(f"t.{c}") for c in tree.columns))


def template_tree(urls: DataFrame, depth: int) -> DataFrame:
    """(host, o1.., g1.., template_n, purity, verdict, hot) for every distinct shaped path of ``urls`` (host, o1.., good: 1, 0 or null)."""
    spark, keys, levels = urls.sparkSession, keys_of(depth), levels_of(depth)
    tree = urls.groupBy("host", *keys).agg(F.count("*").alias("n"), F.count("good").alias("m"), F.count(F.when(F.col("good") == 0, 1)).alias("b"))
    tree = stage_table(spark, tree.select("host", *keys, "n", "m", "b", *(F.col(o).alias(g) for o, g in zip(keys, levels, strict=True))), "paths")
    totals = tree.agg(F.sum("n").alias("n"), F.sum("m").alias("m"), F.sum("b").alias("b")).first()
    prior = 1.0 - totals.b / totals.m if totals.m else 1.0
    for level in range(depth):
        tree = stage_table(spark, generalise(tree, level, levels), "tree")
    for level in reversed(range(depth)):
        tree = stage_table(spark, merge_similar(tree, level, levels), "tree")
    stats = tree.groupBy("host", *levels).agg(F.sum("n").alias("template_n"), ((F.sum("m") - F.sum("b") + F.lit(WEIGHT * prior)) / (F.sum("m") + F.lit(WEIGHT))).alias("purity"))
    judged = tree.alias("t").join(stats.alias("v"), _same(["host", *levels])).select("t.host", *keys, *(f"t.{c}" for c in levels), "template_n", "purity", (F.col("n") * HOT >= F.lit(totals.n or 1)).alias("hot"))
    return stage_table(spark, judged.withColumn("verdict", F.when(F.col("purity") < LEAST_PURITY, "block").otherwise("allow")), "judged")


def judge_urls(pages: DataFrame, labels: DataFrame, rules=RULES, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id, host, path, rule, verdict, template, purity) of every page; ``labels`` (key, good) belong to the number that ends a url's path."""
    spark = pages.sparkSession
    host, path = url_parts(F.col("url"))
    parsed = pages.select(F.col(id_col).alias("page"), F.col(url_col).alias("url")).select("page", host.alias("host"), path.alias("path"))
    keyed = parsed.withColumn("key", F.expr(r"try_cast(nullif(regexp_extract(path, '/([0-9]{1,18})([.][a-z]+|/)?$', 1), '') as bigint)"))
    # Pages without a number never meet a label; they are spread over many join keys.
    keyed = keyed.withColumn("key", F.coalesce("key", -1 - F.pmod(F.xxhash64("page", "path"), F.lit(1 << 30))))
    good = labels.groupBy("key").agg(F.min("good").alias("good"))
    deepest = parsed.agg(F.max(F.size(path_parts(F.col("path"))))).first()[0] or 1
    depth = max(1, min(DEPTH, deepest))
    keys, levels = keys_of(depth), levels_of(depth)
    shaped_urls = stage_table(spark, keyed.join(good, "key", "left").select("page", "host", "path", "good", *(c.alias(o) for o, c in zip(keys, segments(path_parts(F.col("path")), depth), strict=True))), "urls")
    judged = template_tree(shaped_urls, depth)
    verdicts = ["template_n", "purity", "verdict", *levels]
    told = lambda urls, known: urls.alias("t").join(known.alias("v"), _same(["host", *keys]), "left").select("t.*", *verdicts)
    hot = told(shaped_urls, F.broadcast(judged.where("hot")))  # ``HOT`` paths at most
    found = hot.where("verdict is not null").union(told(hot.where("verdict is null").drop(*verdicts), judged.where("not hot"))).alias("t")
    rule = fitting_rule(F.col("t.host"), F.col("t.path"), rules)
    return found.select(
        F.col("page").alias(id_col), F.col("t.host").alias("host"), F.col("t.path").alias("path"), rule["rule"].alias("rule"), F.coalesce(rule["action"], F.col("verdict")).alias("verdict"),
        F.concat(F.col("t.host"), F.lit("/"), F.concat_ws("/", *levels)).alias("template"), "purity",
    )


def op5_url_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Verdict on every ``pages`` url. A page's label is that of the document whose number ends its path: good if its quality is 1 and it isn't toxic."""
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("key"), ((F.coalesce("quality", F.lit(1)) == 1) & (F.coalesce("toxic", F.lit(0)) == 0)).cast("int").alias("good")).where("key is not null")
    return judge_urls(table(spark, sf_dir, "pages"), labels).select("page_id", "host", "path", "rule", "verdict")


def oracle_sql(depth: int = 4) -> str:
    """The same in DuckDB SQL, for paths of at most ``depth`` segments; levels that no path has change nothing."""
    levels, keys = levels_of(depth), keys_of(depth)
    g, o = ", ".join(levels), ", ".join(keys)

    def shape(segment: str) -> str:
        low = f"lower({segment})"
        whens = " ".join(f"WHEN regexp_matches({low}, '{p}') THEN '{n}'" + (f" || regexp_extract({low}, '([.][a-z]{{1,5}})$', 1)" if n in ("{n}", "{h}") else "") for p, n in SHAPES)
        return f"CASE {whens} ELSE {low} END"

    cols = [f"CASE WHEN size >= {i} THEN {shape(f's{i}')} END" for i in range(1, depth)]
    cols.append(f"CASE WHEN size >= {depth} THEN array_to_string(list_transform(parts[{depth}:], lambda x: {shape('x')}), '/') END")
    agrees = f"(om = 0 OR abs(ob - om * (pb / pm)) <= {Z} * sqrt(om * (pb / pm) * (1 - pb / pm)) + 1)"
    same = lambda names: " AND ".join(f"t.{c} IS NOT DISTINCT FROM v.{c}" for c in names)
    ordered = sorted(RULES, key=lambda r: (len(r[1] + r[2]), r), reverse=True)
    fits = lambda h, p: f"(t.host = '{h}' OR ends_with(t.host, '.{h}')) AND starts_with(t.path, '{p}')"
    case = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN '{h}{p}'" for _, h, p in ordered) + " END"
    action = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN '{a}'" for a, h, p in ordered) + " ELSE v.verdict END"
    steps = [
        "rest AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) END AS r FROM pages)",
        "parsed AS (SELECT page_id, coalesce(translate(regexp_extract(r, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host, coalesce(regexp_extract(r, '(?s)^[^/?#]*([^?#]*)', 1), '') AS path FROM rest)",
        "cut AS (SELECT *, list_filter(string_split(path, '/'), lambda x: x <> '') AS parts, TRY_CAST(nullif(regexp_extract(path, '/([0-9]{1,18})([.][a-z]+|/)?$', 1), '') AS BIGINT) AS key FROM parsed)",
        "wide_cut AS (SELECT *, len(parts) AS size, " + ", ".join(f"parts[{i}] AS s{i}" for i in range(1, depth + 1)) + " FROM cut)",
        "good AS (SELECT doc_id AS key, min(CASE WHEN coalesce(quality, 1) = 1 AND coalesce(toxic, 0) = 0 THEN 1 ELSE 0 END) AS good FROM labels WHERE doc_id IS NOT NULL GROUP BY 1)",
        "urls AS (SELECT page_id, host, path, good, " + ", ".join(f"{c} AS {k}" for k, c in zip(keys, cols, strict=True)) + " FROM wide_cut LEFT JOIN good USING (key))",
        f"tree0 AS (SELECT host, {o}, count(*) AS n, count(good) AS m, count(CASE WHEN good = 0 THEN 1 END) AS b, " + ", ".join(f"{k} AS {c}" for k, c in zip(keys, levels, strict=True)) + f" FROM urls GROUP BY host, {o})",
    ]
    k = 0
    others = lambda level: [c for c in ["host", *keys, "n", "m", "b", *levels] if c != levels[level]]
    for level in range(depth):
        c, above = levels[level], ["host", *levels[:level]]
        steps += [
            f"child{k} AS (SELECT {', '.join(above)}, {c}, sum(n) AS own, CAST(sum(m) AS DOUBLE) AS om, CAST(sum(b) AS DOUBLE) AS ob FROM tree{k} WHERE {c} IS NOT NULL GROUP BY ALL)",
            f"wide{k} AS (SELECT {', '.join(above)}, count(*) AS kids, sum(own) AS total FROM child{k} GROUP BY ALL HAVING count(*) > {WIDE})",
            f"few{k} AS (SELECT t.* FROM child{k} t JOIN wide{k} v ON {same(above)} WHERE own * {RARE} < total)",
            f"rest{k} AS (SELECT {', '.join(above)}, sum(om) AS pm, sum(ob) AS pb FROM few{k} GROUP BY ALL)",
            f"rare{k} AS (SELECT t.*, true AS hit FROM few{k} t JOIN rest{k} v ON {same(above)} WHERE {agrees})",
            f"tree{k + 1} AS (SELECT {', '.join('t.' + x for x in others(level))}, CASE WHEN v.hit THEN '*' ELSE t.{c} END AS {c} FROM tree{k} t LEFT JOIN rare{k} v ON {same([*above, c])})",
        ]
        k += 1
    for level in reversed(range(depth)):
        c, rest = levels[level], ["host", *(x for i, x in enumerate(levels) if i != level)]
        steps += [
            f"own{k} AS (SELECT host, {g}, CAST(sum(m) AS DOUBLE) AS om, CAST(sum(b) AS DOUBLE) AS ob FROM tree{k} WHERE {c} IS NOT NULL GROUP BY ALL)",
            f"pool{k} AS (SELECT {', '.join(rest)}, sum(om) AS pm, sum(ob) AS pb FROM own{k} GROUP BY ALL HAVING count(*) > 1)",
            f"alike{k} AS (SELECT t.host, {', '.join('t.' + x for x in levels)}, true AS hit FROM own{k} t JOIN pool{k} v ON {same(rest)} WHERE {agrees})",
            f"tree{k + 1} AS (SELECT {', '.join('t.' + x for x in others(level))}, CASE WHEN v.hit THEN '*' ELSE t.{c} END AS {c} FROM tree{k} t LEFT JOIN alike{k} v ON {same(['host', *levels])})",
        ]
        k += 1
    steps += [
        f"prior AS (SELECT CASE WHEN sum(m) > 0 THEN 1.0 - CAST(sum(b) AS DOUBLE) / sum(m) ELSE 1.0 END AS p FROM tree{k})",
        f"stats AS (SELECT host, {g}, (CAST(sum(m) - sum(b) AS DOUBLE) + {WEIGHT} * (SELECT p FROM prior)) / (sum(m) + {WEIGHT}) AS purity FROM tree{k} GROUP BY ALL)",
        f"judged AS (SELECT t.host, {', '.join('t.' + x for x in keys)}, CASE WHEN purity < {LEAST_PURITY} THEN 'block' ELSE 'allow' END AS verdict FROM tree{k} t JOIN stats v ON {same(['host', *levels])})",
    ]
    return "WITH " + ",\n".join(steps) + f"\nSELECT t.page_id, t.host, t.path, {case} AS rule, {action} AS verdict FROM urls t LEFT JOIN judged v ON {same(['host', *keys])}"
