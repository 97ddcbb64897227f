"""URL filter: explicit rules, then a tree of path templates per host whose branches are judged by smoothed labelled purity.

Null urls and ids, and urls without `://`, have an empty host and path and are judged with those; pages that repeat are judged alike; an empty
table gives no rows; other columns aren't read."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

RULES = (("com/", "allow"), ("example.com/en/", "block"), ("www.example.com/en/", "allow"), ("net/es/", "block"), ("net/fr/", "block"))
CHILDREN, SUPPORT, STRENGTH, CUTOFF, Z2 = 32, 8, 5.0, 0.6, 3.8416


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), upper, upper.lower()), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits and its verdict, else null."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for r, v in sorted(rules, key=lambda x: len(x[0])):
        h, p = r.split("/", 1)
        fits = ((host == h) | F.endswith(host, F.lit(f".{h}"))) & F.startswith(path, F.lit(f"/{p}"))
        rule, verdict = F.when(fits, F.lit(r)).otherwise(rule), F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def template(path: Column) -> Column:
    """The path with runs of digits and long hexadecimal names as wildcards."""
    p = F.regexp_replace(path, r"(^|/)[0-9a-f]{16,}", "$1{h}")
    return F.regexp_replace(p, r"[0-9]+", "{n}")


def _differ(n: Column, good: Column, m: Column, fine: Column) -> Column:
    """Two-proportion z test at 5 % of good of n against fine of m."""
    share = lambda a, b: F.try_divide(a.cast("double"), b.cast("double"))  # noqa: E731  null without pages
    gap, pooled = share(good, n) - share(fine, m), share(good + fine, n + m)
    return F.coalesce(gap * gap > Z2 * pooled * (1 - pooled) * (share(F.lit(1), n) + share(F.lit(1), m)), F.lit(False))


def judge_templates(labelled: DataFrame, children: int = CHILDREN, support: int = SUPPORT, strength: float = STRENGTH, cutoff: float = CUTOFF) -> DataFrame:
    """host, template, verdict from host, template, n (labelled pages), good (of them good): one row per template.

    The tree of each host grows level by level. Where a node has more than `children` different segments below it, those become one wildcard, but for
    segments with `support` labelled pages that differ from their siblings (two-proportion z test, 5 %). Then siblings are put in order of their purity, and
    neighbours that don't differ are merged into one branch, subtrees included; unlabelled segments stay their own. A branch's purity is (good + strength x its
    parent's purity) / (n + strength), an unlabelled one's its parent's; above the roots stands the share of good pages among all labelled ones. A template is
    blocked if the purity of its last branch is under the cutoff. A node goes no deeper where it has one template or no labelled page: nothing is left to
    tell apart. So the number of levels follows the paths; rows are templates, not pages."""
    total = labelled.agg(F.sum("n").alias("n"), F.sum("good").alias("g")).head()
    prior = float((total["g"] or 0) / total["n"]) if total["n"] else 1.0
    of = lambda *c: Window.partitionBy("host", *c)
    smooth = lambda up: F.when(F.col("bn") > 0, (F.col("bg") + strength * up) / (F.col("bn") + strength)).otherwise(up)
    roots = labelled.groupBy("host").agg(F.sum("n").alias("bn"), F.sum("good").alias("bg"))
    seg = F.filter(F.split("template", "/"), lambda x, i: i > 0)
    left = cut(labelled.select("host", "template", "n", "good", seg.alias("seg"), F.lit("").alias("at")).join(roots, "host").withColumn("purity", smooth(F.lit(prior))).drop("bn", "bg"))
    settled, depth = [], 1
    while True:
        size = of("at")
        left = left.withColumns({"nt": F.count("*").over(size), "nl": F.sum("n").over(size)})
        more = (F.size("seg") >= depth) & (F.col("nt") > 1) & (F.col("nl") > 0)
        left = cut(left.withColumn("more", more).drop("nt", "nl"))
        settled.append(left.where(~F.col("more")).select("host", "template", "purity"))
        left = left.where("more").drop("more").withColumn("s", F.element_at("seg", depth))
        if not left.limit(1).count():
            break
        kids = left.groupBy("host", "at", "s").agg(F.sum("n").alias("n"), F.sum("good").alias("good"), F.first("purity").alias("up"))
        every = of("at")
        kids = kids.withColumns({"fan": F.count("*").over(every), "pn": F.sum("n").over(every), "pg": F.sum("good").over(every)})
        stays = (F.col("fan") <= children) | ((F.col("n") >= support) & _differ(F.col("n"), F.col("good"), F.col("pn") - F.col("n"), F.col("pg") - F.col("good")))
        kids = kids.withColumn("name", F.when(stays, F.col("s")).otherwise("*"))
        branch = kids.groupBy("host", "at", "name").agg(F.sum("n").alias("n"), F.sum("good").alias("good"), F.first("up").alias("up"))
        line = of("at").orderBy(F.col("n") == 0, F.try_divide(F.col("good").cast("double"), F.col("n").cast("double")), "name")
        before = [F.lag(c).over(line) for c in ("n", "good")]
        apart = (F.col("n") == 0) | _differ(F.col("n"), F.col("good"), *before)
        branch = branch.withColumn("apart", F.when(apart, 1).otherwise(0)).withColumn("run", F.sum("apart").over(line.rowsBetween(Window.unboundedPreceding, 0)))
        same = of("at", "run")
        branch = branch.withColumns({"bn": F.sum("n").over(same), "bg": F.sum("good").over(same), "to": F.min("name").over(same)})
        branch = branch.select("host", "at", "name", "to", smooth(F.col("up")).alias("new"))
        names = kids.select("host", "at", "s", "name").join(branch, ["host", "at", "name"]).select("host", "at", "s", "to", "new")
        left = left.join(names, ["host", "at", "s"]).select("host", "template", "n", "good", "seg", F.concat("at", F.lit("/"), "to").alias("at"), F.col("new").alias("purity"))
        depth += 1
    out = reduce(DataFrame.unionByName, settled)
    return out.select("host", "template", F.when(F.col("purity") < cutoff, "block").otherwise("allow").alias("verdict"))


def judge(pages: DataFrame, good: DataFrame, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict of every page. good: doc_id, good (0/1) of labelled documents; a page shows the document whose number its path holds."""
    host, path = host_and_path(F.col("url"))
    x = pages.select("page_id", host.alias("host"), path.alias("path"))
    rule, by_rule = rule_of(F.col("host"), F.col("path"), rules)
    x = x.select("*", rule.alias("rule"), by_rule.alias("by_rule"), template(F.col("path")).alias("template"))
    key = F.regexp_extract("path", r"/([0-9]{1,18})[^/0-9]*$", 1).try_cast("long")
    seen = x.select("host", "template", key.alias("doc_id"))
    sums = seen.join(good.where("good is not null").groupBy("doc_id").agg(F.min("good").alias("good")), "doc_id", "left").groupBy("host", "template").agg(F.count("good").alias("n"), F.coalesce(F.sum("good"), F.lit(0)).cast("long").alias("good"))
    verdicts = judge_templates(cut(sums)).where("verdict = 'block'").withColumnRenamed("verdict", "by_template")
    out = x.join(verdicts, ["host", "template"], "left")
    return out.select("page_id", "host", "path", "rule", F.coalesce("by_rule", "by_template", F.lit("allow")).alias("verdict"))


def op3_url_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").select("doc_id", F.when((F.col("quality") == 1) & (F.coalesce("toxic", F.lit(0)) == 0), 1).otherwise(0).alias("good"))
    return judge(table(spark, sf_dir, "pages"), labels)


_FITS = "\n".join(
    f"    WHEN (host = '{r.split('/', 1)[0]}' OR suffix(host, '.{r.split('/', 1)[0]}')) AND prefix(path, '/{r.split('/', 1)[1]}') THEN '{r}'"
    for r, _ in sorted(RULES, key=lambda x: -len(x[0]))
)
LEVELS = 10  # of the SQL, which can't loop; the given tables' paths have fewer segments


def _sql_differ(n: str, good: str, m: str, fine: str) -> str:
    p = f"(({good} + {fine})::DOUBLE / nullif({n} + {m}, 0))"
    gap = f"({good}::DOUBLE / nullif({n}, 0) - {fine}::DOUBLE / nullif({m}, 0))"
    return f"coalesce({gap} * {gap} > {Z2}::DOUBLE * {p} * (1 - {p}) * (1::DOUBLE / nullif({n}, 0) + 1::DOUBLE / nullif({m}, 0)), false)"


_SMOOTH = lambda up: f"CASE WHEN bn > 0 THEN (bg + {STRENGTH}::DOUBLE * {up}) / (bn + {STRENGTH}::DOUBLE) ELSE {up} END"
_LEVELS = "".join(
    f""",
open{d} AS (SELECT *, len(seg) >= {d} AND count(*) OVER w > 1 AND sum(n) OVER w > 0 AS more FROM left{d} WINDOW w AS (PARTITION BY host, spot)),
kid{d} AS (SELECT *, count(*) OVER w AS fan, sum(n) OVER w AS pn, sum(good) OVER w AS pg
  FROM (SELECT host, spot, seg[{d}] AS s, sum(n) AS n, sum(good) AS good, min(purity) AS up FROM open{d} WHERE more GROUP BY ALL) WINDOW w AS (PARTITION BY host, spot)),
named{d} AS (SELECT *, CASE WHEN fan <= {CHILDREN} OR (n >= {SUPPORT} AND {_sql_differ('n', 'good', '(pn - n)', '(pg - good)')}) THEN s ELSE '*' END AS name FROM kid{d}),
side{d} AS (SELECT *, lag(n) OVER w AS ln, lag(good) OVER w AS lg, row_number() OVER w AS rn
  FROM (SELECT host, spot, name, sum(n) AS n, sum(good) AS good, min(up) AS up FROM named{d} GROUP BY ALL) WINDOW w AS (PARTITION BY host, spot ORDER BY n = 0, good::DOUBLE / nullif(n, 0), name)),
run{d} AS (SELECT *, sum(CASE WHEN n = 0 OR {_sql_differ('n', 'good', 'ln', 'lg')} THEN 1 ELSE 0 END) OVER (PARTITION BY host, spot ORDER BY rn) AS run FROM side{d}),
branch{d} AS (SELECT host, spot, name, min(name) OVER w AS next, up, sum(n) OVER w AS bn, sum(good) OVER w AS bg FROM run{d} WINDOW w AS (PARTITION BY host, spot, run)),
left{d + 1} AS (SELECT o.host, o.template, o.n, o.good, o.seg, o.spot || '/' || b.next AS spot, {_SMOOTH('b.up')} AS purity
  FROM open{d} o JOIN named{d} k ON k.host = o.host AND k.spot = o.spot AND k.s = o.seg[{d}] JOIN branch{d} b ON b.host = k.host AND b.spot = k.spot AND b.name = k.name WHERE o.more)"""
    for d in range(1, LEVELS + 1)
)
SQL = {
    "op3_url_verdicts": f"""
WITH cut AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
part AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
  regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM (SELECT page_id, coalesce(rest, '') AS rest FROM cut)),
ruled AS (SELECT *, CASE
{_FITS}
    ELSE NULL END AS rule,
  regexp_replace(regexp_replace(path, '(^|/)[0-9a-f]{{16,}}', '\\1{{h}}', 'g'), '[0-9]+', '{{n}}', 'g') AS template,
  try_cast(nullif(regexp_extract(path, '/([0-9]{{1,18}})[^/0-9]*$', 1), '') AS BIGINT) AS doc_id FROM part),
lab AS (SELECT doc_id, min(CASE WHEN quality = 1 AND coalesce(toxic, 0) = 0 THEN 1 ELSE 0 END) AS good FROM labels WHERE doc_id IS NOT NULL GROUP BY doc_id),
leaf AS (SELECT host, template, count(good) AS n, coalesce(sum(good), 0)::BIGINT AS good, string_split(template, '/')[2:] AS seg
  FROM ruled LEFT JOIN lab USING (doc_id) GROUP BY host, template),
prior AS (SELECT CASE WHEN sum(n) > 0 THEN sum(good)::DOUBLE / sum(n) ELSE 1.0::DOUBLE END AS prior FROM leaf),
left1 AS (SELECT l.host, l.template, l.n, l.good, l.seg, '' AS spot, {_SMOOTH('prior')} AS purity
  FROM leaf l JOIN (SELECT host, sum(n) AS bn, sum(good) AS bg FROM leaf GROUP BY host) USING (host), prior){_LEVELS},
verdicts AS ({' UNION ALL '.join(f'SELECT host, template, purity FROM open{d} WHERE NOT more' for d in range(1, LEVELS + 1))} UNION ALL SELECT host, template, purity FROM left{LEVELS + 1})
SELECT r.page_id, r.host, r.path, r.rule, CASE WHEN r.rule IN ({', '.join(f"'{r}'" for r, v in RULES if v == 'allow')}) THEN 'allow' WHEN r.rule IS NOT NULL THEN 'block' WHEN v.purity < {CUTOFF}::DOUBLE THEN 'block' ELSE 'allow' END AS verdict
FROM ruled r LEFT JOIN verdicts v ON v.host = r.host AND v.template = r.template
"""
}
QUERIES = {"op3_url_verdicts": op3_url_verdicts}
