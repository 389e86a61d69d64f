"""URL verdicts by rules and by a path-template tree; DataFrame functions only.

Host: after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z
lower-cased; path: from there up to ``?``, ``#`` or the end. Null, or no
``://``: both empty. A rule (host suffix and path prefix) fits its host and all
subdomains; the longest fitting rule decides.

Where no rule fits, the host's template tree does. A node is a path prefix.
Below each node, segment by segment, a segment is literal if it holds at least
``support`` pages and ``share`` of the node's pages; any other segment, and any
with a digit, is variable and becomes ``*``. Segments deeper than ``levels``
make one ``**``. What is left of a path is its template, a node of the tree.

Rows that a rule has judged are the labels. Purity (share of blocked labels) is
smoothed from the root down. A node expects of a branch that it knows nothing of
the mean purity of its labelled branches, each counted once whatever its pages,
with ``strength`` branches of its own expectation added; the root expects
``prior``. So a branch does not inherit the verdict of one or two siblings, and
verdicts do not depend on the volume of a crawl. A template's purity is its
blocked share with ``strength`` pages of its parent's expectation added.

Templates below one node, in the order of their blocked share, are merged with
their neighbours as long as the two shares do not differ by a two-proportion
test (``z``): statistically similar branches pool their labels. Templates
without labels are never merged. A template is rejected when its purity exceeds
``reject``.

Every row gets a verdict, with empty host and path too; repeated rows and rows
without an id are rows of their own; columns of other names are ignored.
Counting happens on distinct (host, skeleton) pairs, so a hot host is
pre-aggregated, and a node has at most 1 / share literal branches. An empty
table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .exchange import saved

#: (rule, verdict)
RULES = (("com/", "allow"), ("example.com/en/", "block"), ("www.example.com/en/", "allow"), ("net/es/", "block"), ("net/fr/", "block"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.expr("substring({0}, instr({0}, '://') + 3)".format("`__url`"))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(F.translate(host, UPPER, LOWER), F.lit("")), F.coalesce(path, F.lit(""))


def rule_columns(host: Column, path: Column, rules) -> tuple[Column, Column]:
    """(rule, its verdict) of the longest rule that fits; null where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for text, says in sorted(rules, key=lambda r: (len(r[0]), r[0])):
        own, slash, rest = text.partition("/")
        fits = ((host == own) | host.endswith("." + own)) & path.startswith(slash + rest)
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(says)).otherwise(verdict)
    return rule, verdict


class UrlFilter:
    def __init__(self, rules=RULES, share: float = 0.01, support: int = 4, levels: int = 6, strength: float = 10.0, z: float = 1.96, reject: float = 0.5, prior: float = 0.2):
        self.rules, self.share, self.support, self.levels = rules, share, support, levels
        self.strength, self.z, self.reject, self.prior = strength, z, reject, prior

    def judged(self, pages: DataFrame, id_col: str, url_col: str) -> DataFrame:
        named = pages.select(F.col(id_col), F.col(url_col).cast("string").alias("__url"))
        host, path = host_and_path(F.col("__url"))
        named = named.select(id_col, host.alias("host"), path.alias("path"))
        rule, says = rule_columns(F.col("host"), F.col("path"), self.rules)
        # one pattern wildcards every segment with a digit; what is deeper than the tree is one segment
        skeleton = F.regexp_replace("path", r"[^/]*[0-9][^/]*", "*")
        parts = F.split(skeleton, "/")
        deep = F.size(parts) > self.levels + 1
        skeleton = F.when(deep, F.concat(F.array_join(F.slice(parts, 1, self.levels + 1), "/"), F.lit("/**"))).otherwise(skeleton)
        return named.select(id_col, "host", "path", rule.alias("rule"), says.alias("says"), skeleton.alias("skeleton"))

    def tree(self, judged: DataFrame) -> DataFrame:
        """(host, skeleton, template, labels, blocked) for each distinct (host, skeleton): segments are generalised level by level."""
        rows = judged.groupBy("host", "skeleton").agg(
            F.count(F.lit(1)).alias("pages"), F.count("says").alias("labels"), F.sum(F.when(F.col("says") == "block", 1).otherwise(0)).alias("blocked")
        )
        rows = saved(rows.withColumn("template", F.lit("")).withColumn("segments", F.split("skeleton", "/")))
        for level in range(1, min(self.levels + 1, (rows.agg(F.max(F.size("segments"))).first()[0] or 1) - 1) + 1):
            segment = F.get("segments", F.lit(level))
            sums = rows.where(segment.isNotNull()).groupBy("host", "template", segment.alias("segment")).agg(F.sum("pages").alias("n"))
            sums = saved(sums)
            whole = rows.groupBy(F.col("host").alias("h"), F.col("template").alias("t")).agg(F.sum("pages").alias("all"))
            literal = sums.where(~F.col("segment").isin("*", "**") & (F.col("n") >= self.support)).join(whole, (F.col("host") == F.col("h")) & (F.col("template") == F.col("t")))
            literal = literal.where(F.col("n") >= F.lit(self.share) * F.col("all")).select(F.col("host").alias("h"), F.col("template").alias("t"), F.col("segment").alias("s"))
            named = rows.join(literal, (F.col("host") == F.col("h")) & (F.col("template") == F.col("t")) & (segment == F.col("s")), "left")
            kept = F.when(segment == "**", F.lit("**")).otherwise(F.coalesce("s", F.lit("*")))
            rows = saved(named.withColumn("template", F.when(segment.isNull(), F.col("template")).otherwise(F.concat("template", F.lit("/"), kept))).drop("h", "t", "s"))
        return rows.select("host", "skeleton", "template", "labels", "blocked")

    def purities(self, tree: DataFrame) -> DataFrame:
        """(host, template, purity) of all templates."""
        k = F.lit(float(self.strength))
        leaves = saved(tree.groupBy("host", "template").agg(F.sum("labels").alias("labels"), F.sum("blocked").alias("blocked")))
        parts = F.split("template", "/")
        # every node on the way to a template: the host is the empty prefix; a template counts as a branch of its parent
        nodes = leaves.where("labels > 0").select("host", "labels", "blocked", F.explode(F.transform(F.sequence(F.lit(1), F.size(parts)), lambda d: F.struct(d.alias("depth"), F.array_join(F.slice(parts, 1, d), "/").alias("node")))).alias("at"))
        nodes = nodes.groupBy("host", F.col("at.depth").alias("depth"), F.col("at.node").alias("node")).agg((F.sum("blocked") / F.sum("labels")).alias("q"))
        up = nodes.where("depth > 1").select("host", (F.col("depth") - 1).alias("depth"), F.regexp_replace("node", "/[^/]*$", "").alias("node"), "q")
        branches = saved(up.groupBy("host", "depth", "node").agg(F.sum("q").alias("q"), F.count(F.lit(1)).alias("m")))
        # what each parent of a template expects, from the host down
        asked = leaves.select("host", F.regexp_replace("template", "/[^/]*$", "").alias("parent")).distinct()
        way = F.split("parent", "/")
        steps = asked.select("host", "parent", F.explode(F.transform(F.sequence(F.lit(1), F.size(way)), lambda d: F.struct(d.alias("depth"), F.array_join(F.slice(way, 1, d), "/").alias("node")))).alias("at"))
        steps = steps.select("host", "parent", F.col("at.depth").alias("depth"), F.col("at.node").alias("node")).join(branches, ["host", "depth", "node"], "left")
        steps = steps.groupBy("host", "parent").agg(F.array_sort(F.collect_list(F.struct("depth", F.coalesce("q", F.lit(0.0)).alias("q"), F.coalesce("m", F.lit(0)).alias("m")))).alias("steps"))
        expects = F.aggregate("steps", F.lit(float(self.prior)), lambda p, s: (s["q"] + k * p) / (s["m"] + k))
        parents = steps.select("host", "parent", F.round(expects, 9).alias("expected"))
        rows = leaves.withColumn("parent", F.regexp_replace("template", "/[^/]*$", "")).join(parents, ["host", "parent"])
        # neighbours in the order of their blocked share that the test does not tell apart are one branch
        order = Window.partitionBy("host", "parent").orderBy(F.col("blocked") / F.col("labels"), "template")
        before = lambda c: F.lag(c).over(order).cast("double")
        l1, b1, l2, b2 = before("labels"), before("blocked"), F.col("labels").cast("double"), F.col("blocked").cast("double")
        pooled = (b1 + b2) / (l1 + l2)
        gap, spread = b2 / l2 - b1 / l1, pooled * (F.lit(1.0) - pooled) * (F.lit(1.0) / l1 + F.lit(1.0) / l2)
        apart = F.when(l1.isNull() | (F.round(gap * gap, 9) > F.round(F.lit(self.z * self.z) * spread, 9)), 1).otherwise(0)
        known = rows.where("labels > 0").withColumn("apart", apart)
        known = known.withColumn("branch", F.sum("apart").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
        merged = known.groupBy("host", "parent", "branch").agg(F.sum("labels").alias("l"), F.sum("blocked").alias("b"))
        known = known.join(merged, ["host", "parent", "branch"]).select("host", "template", ((F.col("b") + k * F.col("expected")) / (F.col("l") + k)).alias("purity"))
        unknown = rows.where("labels = 0").select("host", "template", F.col("expected").alias("purity"))
        return known.unionByName(unknown).select("host", "template", F.round("purity", 9).alias("purity"))

    def templates(self, judged: DataFrame) -> DataFrame:
        """(host, skeleton, template, purity) for each distinct (host, skeleton)."""
        tree = self.tree(judged)
        return tree.select("host", "skeleton", "template").join(self.purities(tree), ["host", "template"])

    def apply(self, pages: DataFrame, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
        """(id, host, path, rule, verdict, template, purity) for each row."""
        judged = self.judged(pages, id_col, url_col)
        said = F.when(F.col("purity") > self.reject, F.lit("block")).otherwise(F.lit("allow"))
        joined = judged.join(self.templates(judged), ["host", "skeleton"], "left")
        return joined.select(id_col, "host", "path", "rule", F.coalesce("says", said).alias("verdict"), "template", "purity")


def oracle_sql(levels: int = 6) -> str:
    """The same rows in DuckDB."""
    cases = " ".join(
        f"WHEN (host = '{own}' OR ends_with(host, '.{own}')) AND starts_with(path, '/{rest}') THEN '{{}}'".format(text)
        for text, own, rest in sorted(((r, *r.split("/", 1)) for r, _ in RULES), key=lambda r: (-len(r[0]), r[0]))
    )
    says = " ".join(f"WHEN '{r}' THEN '{v}'" for r, v in RULES)
    steps = ""
    for level in range(1, levels + 2):
        was = f"t{level - 1}"
        steps += f"""
s{level} AS (SELECT host, template, segs[{level + 1}] AS seg, sum(pages) AS n FROM {was} WHERE len(segs) > {level} GROUP BY ALL),
w{level} AS (SELECT host, template, sum(pages) AS whole FROM {was} GROUP BY ALL),
l{level} AS (SELECT host, template, seg FROM s{level} JOIN w{level} USING (host, template) WHERE seg NOT IN ('*', '**') AND n >= 4 AND n >= 0.01::DOUBLE * whole),
t{level} AS (SELECT t.host, skeleton, segs, pages, labels, blocked, CASE WHEN len(segs) <= {level} THEN t.template ELSE t.template || '/' || CASE WHEN segs[{level + 1}] = '**' THEN '**' ELSE coalesce(l.seg, '*') END END AS template
  FROM {was} t LEFT JOIN l{level} l ON t.host = l.host AND t.template = l.template AND segs[{level + 1}] = l.seg),"""
    expects = "0.2::DOUBLE"
    for d in range(levels + 1):
        expects = f"CASE WHEN depth > {d} THEN (coalesce(q[{d + 1}], 0) + 10.0::DOUBLE * {expects}) / (coalesce(m[{d + 1}], 0) + 10.0::DOUBLE) ELSE {expects} END" if d else f"(coalesce(q[1], 0) + 10.0::DOUBLE * {expects}) / (coalesce(m[1], 0) + 10.0::DOUBLE)"
    return f"""
WITH cut AS (SELECT page_id, CASE WHEN position('://' IN url) > 0 THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages),
named AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), '{UPPER}', '{LOWER}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut),
ruled AS (SELECT *, CASE {cases} END AS rule FROM named),
marked AS (SELECT *, CASE rule {says} END AS says, string_split(regexp_replace(path, '[^/]*[0-9][^/]*', '*', 'g'), '/') AS parts FROM ruled),
judged AS (SELECT page_id, host, path, rule, says, CASE WHEN len(parts) > {levels + 1} THEN array_to_string(parts[:{levels + 1}], '/') || '/**' ELSE array_to_string(parts, '/') END AS skeleton FROM marked),
t0 AS (SELECT host, skeleton, string_split(skeleton, '/') AS segs, '' AS template, count(*) AS pages, count(says) AS labels, count(*) FILTER (says = 'block') AS blocked FROM judged GROUP BY host, skeleton),{steps}
leaves AS (SELECT host, template, regexp_replace(template, '/[^/]*$', '') AS parent, sum(labels) AS labels, sum(blocked) AS blocked FROM t{levels + 1} GROUP BY ALL),
split AS (SELECT *, string_split(template, '/') AS p FROM leaves WHERE labels > 0),
nodes AS (SELECT host, depth, node, sum(blocked) / sum(labels)::DOUBLE AS q FROM (SELECT host, labels, blocked, d AS depth, array_to_string(p[:d], '/') AS node FROM split, range(1, {levels + 3}) r(d) WHERE d <= len(p)) GROUP BY ALL),
branches AS (SELECT host, depth - 1 AS depth, regexp_replace(node, '/[^/]*$', '') AS node, sum(q) AS q, count(*) AS m FROM nodes WHERE depth > 1 GROUP BY ALL),
asked AS (SELECT DISTINCT host, parent, len(string_split(parent, '/')) AS depth FROM leaves),
way AS (SELECT a.host, a.parent, a.depth, list(q ORDER BY d) AS q, list(m ORDER BY d) AS m FROM (SELECT a.*, d, array_to_string(string_split(parent, '/')[:d], '/') AS node FROM asked a, range(1, {levels + 3}) r(d) WHERE d <= a.depth) a LEFT JOIN branches b ON a.host = b.host AND a.node = b.node AND a.d = b.depth GROUP BY ALL),
parents AS (SELECT host, parent, round({expects}, 9) AS expected FROM way),
lv AS (SELECT l.*, expected, lag(labels) OVER o::DOUBLE AS l1, lag(blocked) OVER o::DOUBLE AS b1 FROM leaves l JOIN parents USING (host, parent) WHERE labels > 0 WINDOW o AS (PARTITION BY host, parent ORDER BY blocked / labels::DOUBLE, template)),
ap AS (SELECT *, (b1 + blocked) / (l1 + labels) AS pooled FROM lv),
tested AS (SELECT *, CASE WHEN l1 IS NULL OR round((blocked / labels::DOUBLE - b1 / l1) * (blocked / labels::DOUBLE - b1 / l1), 9) > round({1.96 * 1.96!r}::DOUBLE * (pooled * (1.0::DOUBLE - pooled) * (1.0::DOUBLE / l1 + 1.0::DOUBLE / labels)), 9) THEN 1 ELSE 0 END AS apart FROM ap),
branched AS (SELECT *, sum(apart) OVER (PARTITION BY host, parent ORDER BY blocked / labels::DOUBLE, template) AS branch FROM tested),
told AS (SELECT host, template, round((sum(blocked) OVER g + 10.0::DOUBLE * expected) / (sum(labels) OVER g + 10.0::DOUBLE), 9) AS purity FROM branched WINDOW g AS (PARTITION BY host, parent, branch)
  UNION ALL SELECT host, template, expected FROM leaves JOIN parents USING (host, parent) WHERE labels = 0)
SELECT page_id, host, path, rule, coalesce(says, CASE WHEN purity > 0.5 THEN 'block' ELSE 'allow' END) AS verdict, template, purity
FROM judged LEFT JOIN (SELECT host, skeleton, template FROM t{levels + 1}) USING (host, skeleton) LEFT JOIN told USING (host, template)"""
