"""URL filter by a path-template tree; DataFrame functions only.

Rules decide first: the longest rule that fits the host (or a parent domain) and the start of the path.  Where none
fits, the page's template decides.  Each host has a tree of path segments.  Runs of digits become wildcards; a
segment becomes one too where its parent has many different children and it holds a small share of them.  On every
level, sibling branches whose labelled shares do not differ by more than chance are merged into one class, unlabelled
ones with them, and what lies below is pooled.  A page goes by the smoothed share of bad labels of its own class or, if
that has no label, of the nearest class above it; where the share is high it is rejected.  Labels are the pages that a
rule decides, or a table of the caller's.

Everything after the first grouping works on the tree, whose size is that of hosts and templates, not of pages; only
rejected templates are joined back.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evoshape.llm.shared import settle

Rule = tuple[str, str, str]  # (host, path, allow or block)
DEPTH = 4  # levels that the SQL spells out; the tree itself has as many as it needs
MANY, SHARE = 50, 0.02
SMOOTH, REJECT, CLOSE = 5.0, 0.6, 1e-9


def host_and_path(url: str) -> tuple[Column, Column]:
    """Host, A-Z lowered, and path of the column named ``url``; both empty for a null url and for one without ``://``."""
    rest = F.when(F.col(url).contains("://"), F.expr(f"substring(`{url}`, locate('://', `{url}`) + 3)")).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, "^([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return host, F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def decide(host: Column, path: Column, rules: list[Rule]) -> Column:
    """The longest rule that fits, as struct(rule, verdict); null if none does. Rules are a short list; equal lengths go by text."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for h, p, verdict in sorted(rules, key=lambda r: (len(r[0] + r[1]), r[0] + r[1])):
        fits = (host == h) | host.endswith(f".{h}")
        out = F.when(fits & path.startswith(p), F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def segments(path: Column) -> Column:
    """All segments, digits as wildcards."""
    kept = F.filter(F.split(path, "/"), lambda s: s != "")
    return F.transform(kept, lambda s: F.regexp_replace(s, "[0-9]+", "*"))


def template_tree(pages: DataFrame) -> DataFrame:
    """From (host, segs, bad: 1, 0 or null): one row for each host and segments, with its template, n, labelled and bad.

    Levels go on while some branch has more than MANY longer paths; below, no segment can become a wildcard, so the
    rest of each path joins its template as it is.
    """
    tree = pages.groupBy("host", "segs").agg(F.count(F.lit(1)).alias("n"), F.count("bad").alias("labelled"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad"))
    tree = settle(tree.withColumn("template", F.expr("cast(array() as array<string>)")))
    d = 0
    while tree.filter(F.size("segs") > d).groupBy("host", "template").count().filter(F.col("count") > MANY).limit(1).count():
        d += 1
        seg = F.get(F.col("segs"), F.lit(d - 1))
        kids = tree.filter(seg.isNotNull()).groupBy("host", "template", seg.alias("seg")).agg(F.sum("n").alias("kid_n"))
        parents = kids.groupBy("host", "template").agg(F.sum("kid_n").alias("all_n"), F.count(F.lit(1)).alias("kinds"))
        variable = kids.join(parents, ["host", "template"]).filter((F.col("kinds") > MANY) & (F.col("kid_n") < SHARE * F.col("all_n"))).select("host", "template", "seg", F.lit(True).alias("variable"))
        tree = tree.withColumn("seg", seg).join(variable, ["host", "template", "seg"], "left")
        step = F.when(F.col("seg").isNull(), F.col("template")).otherwise(F.concat("template", F.array(F.when(F.col("variable"), F.lit("*")).otherwise(F.col("seg")))))
        tree = settle(tree.select("host", "segs", "n", "labelled", "bad", step.alias("template")))  # keeps plans short
    rest = F.slice("segs", F.lit(d + 1), F.greatest(F.size("segs") - d, F.lit(0)))
    return tree.withColumn("template", F.concat("template", rest))


#: What merged branches are called: no segment holds a slash.
MERGED = "/"


def classes(tree: DataFrame) -> DataFrame:
    """The tree with ``class``: on each level the segment of a branch that differs from its siblings, else MERGED.

    Levels go on while some class has branches that could still differ.
    """
    out = settle(tree.withColumn("class", F.expr("cast(array() as array<string>)")))
    d = 0
    while out.groupBy("host", "class").agg(F.count_distinct(F.slice("template", F.lit(d + 1), F.greatest(F.size("template") - d, F.lit(0)))).alias("kinds")).filter("kinds > 1").limit(1).count():
        d += 1
        seg = F.get(F.col("template"), F.lit(d - 1))
        kids = out.filter(seg.isNotNull()).groupBy("host", "class", seg.alias("seg")).agg(F.sum("labelled").alias("l"), F.sum("bad").alias("b"))
        pools = kids.groupBy("host", "class").agg((F.sum("b") / F.greatest(F.sum("l"), F.lit(1))).alias("p"))
        p, b, l = F.col("p"), F.col("b"), F.col("l")  # noqa: E741
        same = F.abs(b - p * l) <= 2 * F.sqrt(p * (1 - p) * l) + CLOSE
        named = kids.join(pools, ["host", "class"]).select("host", "class", "seg", F.when(same, F.lit(MERGED)).otherwise(F.col("seg")).alias("label"))
        step = F.when(F.col("seg").isNull(), F.col("class")).otherwise(F.concat("class", F.array("label")))
        out = settle(out.withColumn("seg", seg).join(named, ["host", "class", "seg"], "left").select("host", "segs", "n", "labelled", "bad", "template", step.alias("class")))  # keeps plans short
    return out


def rejected(tree: DataFrame) -> DataFrame:
    """(host, segs) whose nearest labelled class, their own or one above, has a high smoothed share of bad labels."""
    known = classes(tree)
    above = F.explode(F.transform(F.sequence(F.lit(0), F.size("class")), lambda n: F.slice("class", F.lit(1), n)))
    nodes = known.groupBy("host", "class").agg(F.sum("labelled").alias("l"), F.sum("bad").alias("b"))
    shares = nodes.withColumn("class", above).groupBy("host", "class").agg(F.sum("l").alias("l"), F.sum("b").alias("b")).filter("l > 0")
    shares = shares.select("host", "class", (F.col("b") / (F.col("l") + SMOOTH)).alias("share"))
    tried = nodes.select("host", F.col("class").alias("own"), above.alias("class")).join(shares, ["host", "class"])
    nearest = tried.groupBy("host", "own").agg(F.max_by("share", F.size("class")).alias("share"))
    bad = nearest.filter(F.col("share") >= REJECT).select("host", F.col("own").alias("class"))
    return known.join(bad, ["host", "class"], "left_semi").select("host", "segs")


def judge(pages: DataFrame, rules: list[Rule], labels: DataFrame | None = None, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """Per row: page_id, host, path, rule and verdict.

    labels: (page_id, bad), or none to learn from the pages that a rule decides. Null urls, and those without
    ``://``, have an empty host and path; no rule fits an empty host, and its template is judged like any other. A
    host without a label keeps its pages.
    Repeated rows repeat. An empty table gives no rows.
    """
    base = pages.select(pages[id_col].alias("page_id"), pages[url_col].cast("string").alias("url"))
    host, path = host_and_path("url")
    base = base.select("page_id", host.alias("host"), path.alias("path"))
    base = base.withColumn("hit", decide(F.col("host"), F.col("path"), rules)).withColumn("segs", segments(F.col("path")))
    if labels is None:
        learn = base.withColumn("bad", F.when(F.col("hit").isNotNull(), (F.col("hit.verdict") == "block").cast("int")))
    else:
        learn = base.join(labels.select(F.col("page_id"), F.col("bad").cast("int")).dropDuplicates(["page_id"]), "page_id", "left")
    tree = template_tree(learn.select("host", "segs", "bad"))
    bad = rejected(tree).withColumn("rejected", F.lit(True))
    out = base.join(bad, ["host", "segs"], "left")
    by_template = F.when(F.col("rejected"), F.lit("block")).otherwise(F.lit("allow"))
    return out.select("page_id", "host", "path", F.col("hit.rule").alias("rule"), F.coalesce("hit.verdict", by_template).alias("verdict"))


def oracle(rules: list[Rule], table: str = "pages") -> str:
    """The same as one SQL statement."""
    order = sorted(rules, key=lambda r: (-len(r[0] + r[1]), r[0] + r[1]))
    when = lambda out: "CASE " + " ".join(f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{h + p if out == 'rule' else v}'" for h, p, v in order) + " END"
    steps = ["t0 AS (SELECT host, segs, count(*) AS n, count(bad) AS labelled, coalesce(sum(bad), 0) AS bad, []::VARCHAR[] AS template FROM base GROUP BY host, segs)"]

    def level(before: list[str], d: int) -> list[str]:
        t = f"t{d - 1}"
        return [
            *before,
            f"k{d} AS (SELECT host, template, segs[{d}] AS seg, sum(n) AS kid_n FROM {t} WHERE segs[{d}] IS NOT NULL GROUP BY ALL)",
            f"v{d} AS (SELECT host, template, seg FROM k{d} JOIN (SELECT host, template, sum(kid_n) AS all_n, count(*) AS kinds FROM k{d} GROUP BY ALL) USING (host, template) WHERE kinds > {MANY} AND kid_n < {SHARE} * all_n)",
            f"t{d} AS (SELECT {t}.host, segs, n, labelled, bad, CASE WHEN segs[{d}] IS NULL THEN {t}.template ELSE list_append({t}.template, CASE WHEN v{d}.seg IS NOT NULL THEN '*' ELSE segs[{d}] END) END AS template FROM {t} LEFT JOIN v{d} ON {t}.host = v{d}.host AND {t}.template = v{d}.template AND segs[{d}] = v{d}.seg)",
        ]

    def merge(before: list[str], d: int) -> list[str]:
        c = f"c{d - 1}"
        return [
            *before,
            f"q{d} AS (SELECT host, class, template[{d}] AS seg, sum(labelled) AS l, sum(bad) AS b FROM {c} WHERE template[{d}] IS NOT NULL GROUP BY ALL)",
            f"p{d} AS (SELECT host, class, sum(b) / greatest(sum(l), 1) AS p FROM q{d} GROUP BY ALL)",
            f"g{d} AS (SELECT host, class, seg, CASE WHEN abs(b - p * l) <= 2 * sqrt(p * (1 - p) * l) + {CLOSE} THEN '{MERGED}' ELSE seg END AS label FROM q{d} JOIN p{d} USING (host, class))",
            f"c{d} AS (SELECT {c}.host, segs, labelled, bad, template, CASE WHEN template[{d}] IS NULL THEN {c}.class ELSE list_append({c}.class, label) END AS class FROM {c} LEFT JOIN g{d} ON {c}.host = g{d}.host AND {c}.class = g{d}.class AND template[{d}] = g{d}.seg)",
        ]

    tree = ",\n".join(reduce(level, range(1, DEPTH + 1), steps))
    grouped = ",\n".join(reduce(merge, range(1, DEPTH + 1), [f"c0 AS (SELECT *, []::VARCHAR[] AS class FROM t{DEPTH})"]))
    return f"""
WITH parts AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path
  FROM (SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM {table})
), ruled AS (
  SELECT *, {when("rule")} AS rule, {when("verdict")} AS by_rule,
         list_transform(list_filter(string_split(path, '/'), lambda s: s <> ''), lambda s: regexp_replace(s, '[0-9]+', '*', 'g'))[1:{DEPTH}] AS segs
  FROM parts
), base AS (SELECT *, CASE by_rule WHEN 'block' THEN 1 WHEN 'allow' THEN 0 END AS bad FROM ruled),
{tree},
{grouped},
every AS (
  SELECT host, class[1:d] AS class, sum(bad) / (sum(labelled) + {SMOOTH}) AS share
  FROM (SELECT *, unnest(range(len(class) + 1)) AS d FROM c{DEPTH}) GROUP BY host, class[1:d] HAVING sum(labelled) > 0
),
nearest AS (SELECT c.host, c.segs, arg_max(share, len(e.class)) AS share FROM c{DEPTH} c JOIN every e ON c.host = e.host AND c.class[1:len(e.class)] = e.class GROUP BY c.host, c.segs),
rejected AS (SELECT host, segs FROM nearest WHERE share >= {REJECT})
SELECT page_id, base.host, path, rule, coalesce(by_rule, CASE WHEN rejected.host IS NOT NULL THEN 'block' ELSE 'allow' END) AS verdict
FROM base LEFT JOIN rejected ON base.host = rejected.host AND base.segs = rejected.segs
"""
