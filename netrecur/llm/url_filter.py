"""URL filtering: explicit rules first, then a path-template tree per host.  DataFrame functions only.

Every path becomes segments; runs of digits and long hexadecimal runs are wildcards
at once.  Level by level, under one parent template of one host, the segments
become ``*`` where they vary (``VARIED_KINDS`` kinds or more, and ``VARIED_SHARE`` of
the pages), and branches whose share of blocked pages does not differ from that of
their siblings (two-proportion z under ``SAME_Z``, ``LEAST_LABELLED`` labelled pages
on both sides) merge into ``~``.  Levels go as deep as paths branch: a path that is
alone under its parent template keeps its rest and takes no more levels.

Pages that a rule decides are the labelled ones.  A template's purity is its share
of blocked pages among its labelled ones, smoothed with ``WEIGHT`` pages of the
share of blocked pages among all labelled ones; from ``REJECT`` on, its other pages are
blocked.  A template without labelled pages gives no evidence and is allowed.

The tree is built on the distinct templates with their counts (summed map-side), so
a host with a third of all pages is a few rows.  Templates are broadcast to the
pages while they are at most ``BROADCAST_TEMPLATES``, and joined beyond that.

Defined results: a null url and one without ``://`` have empty host and path and
form a template like any other; rules of equal length decide by the greater rule
text; repeated rows are judged alike; urls of any length and depth are read whole; an
empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netrecur.llm.common import stage, table, thin

VARIED_KINDS, VARIED_SHARE = 20, 0.3
SAME_Z, LEAST_LABELLED = 1.96, 5
WEIGHT, REJECT = 4.0, 0.5
BROADCAST_TEMPLATES = 100_000
_CAPITALS, _SMALL = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Fixed by the contract: (rule, verdict); a rule is host and path prefix.
RULES = (("com/en/", "block"), ("example.com/en/7", "allow"), ("net/de/", "allow"), ("example.net/de/8", "block"), ("org/es/", "block"))


def split_url(url: F.Column) -> tuple[F.Column, F.Column]:
    rest = F.when(F.instr(url, "://") > 0, F.regexp_replace(url, r"(?s)^.*?://", "")).otherwise("")
    rest = F.coalesce(rest, F.lit(""))
    return F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), _CAPITALS, _SMALL), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def match_rules(host: F.Column, path: F.Column, rules) -> F.Column:
    """struct(size, rule, verdict) of the longest rule that fits, null if none does."""
    fits = []
    for rule, verdict in rules:
        at = rule.index("/")
        fit = ((host == rule[:at]) | host.endswith("." + rule[:at])) & path.startswith(rule[at:])
        fits.append(F.when(fit, F.struct(F.lit(len(rule)).alias("size"), F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))))
    return F.array_max(F.array(*fits)) if fits else F.lit(None).cast("struct<size:int,rule:string,verdict:string>")


def _segments(path: F.Column) -> F.Column:
    """The segments of a path, with wildcards for digits and hexadecimal runs."""
    parts = F.filter(F.split(path, "/"), lambda s: s != "")
    return F.transform(parts, lambda s: F.regexp_replace(F.regexp_replace(s, r"\b[0-9a-f]{12,}\b", "{x}"), r"[0-9]+", "{n}"))


def template_verdicts(pages: DataFrame) -> DataFrame:
    """(host, segments, template, purity, rejected) from (host, segments, verdict) rows."""
    counts = [F.count(F.lit(1)).alias("n"), F.count("verdict").alias("labelled"), F.coalesce(F.sum((F.col("verdict") == "block").cast("long")), F.lit(0)).alias("blocked")]
    tree = stage(pages.groupBy("host", "segments").agg(*counts).withColumn("prefix", F.col("host")), "templates")
    whole = tree.agg(F.sum("labelled").alias("labelled"), F.sum("blocked").alias("blocked")).first()
    prior = (whole["blocked"] or 0) / (whole["labelled"] or 1)
    columns, done, level = tree.columns, None, 0
    while tree.head(1):
        level += 1
        own, parent = F.coalesce(F.get("segments", F.lit(level - 1)), F.lit("")), ["host", "prefix"]
        tree = tree.withColumn("own", own)
        branches = tree.groupBy(*parent, "own").agg(F.count(F.lit(1)).alias("rows"), F.sum("n").alias("bn"), F.sum("labelled").alias("bl"), F.sum("blocked").alias("bb"))
        total = branches.groupBy(*parent).agg(F.sum((F.col("own") != "").cast("long")).alias("kinds"), F.sum("rows").alias("rows"), F.sum("bn").alias("pn"), F.sum("bl").alias("pl"), F.sum("bb").alias("pb"))
        others = F.col("pl") - F.col("bl")
        p = F.try_divide("pb", "pl")
        spread = p * (1 - p) * (F.try_divide(F.lit(1.0), "bl") + F.try_divide(F.lit(1.0), others))
        apart = F.abs(F.try_divide("bb", "bl") - F.try_divide(F.col("pb") - F.col("bb"), others))
        same = (F.col("bl") >= LEAST_LABELLED) & (F.col("pl") - F.col("bl") >= LEAST_LABELLED) & ((apart == 0) | (apart < SAME_Z * F.sqrt(spread)))
        varied = (F.col("kinds") >= VARIED_KINDS) & (F.col("kinds") >= VARIED_SHARE * F.col("pn"))
        name = F.when(varied, "*").when(same, "~").otherwise(F.col("own"))
        named = branches.drop("rows").join(total, parent).select(*parent, "own", F.when(F.col("own") == "", "").otherwise(F.concat(F.lit("/"), name)).alias("next"), (F.col("rows") == 1).alias("alone"))
        after = stage(tree.join(named, [*parent, "own"]), "tree")
        # A path that ends here or is alone under its parent is done; none of its later segments could be folded.
        ends = (F.size("segments") < level) | F.col("alone")
        rest = F.when(F.size("segments") < level, "").otherwise(F.concat(F.lit("/"), F.array_join(F.slice("segments", level, F.size("segments")), "/")))
        finished = after.where(ends).withColumn("prefix", F.concat("prefix", rest)).select(*columns)
        done = finished if done is None else done.unionByName(finished)
        tree = after.where(~ends).withColumn("prefix", F.concat("prefix", "next")).select(*columns)
    done = tree if done is None else done
    sums = done.groupBy("host", "prefix").agg(F.sum("labelled").alias("l"), F.sum("blocked").alias("b"))
    purity = (F.col("b") + WEIGHT * F.lit(prior)) / (F.col("l") + WEIGHT)
    judged = sums.select("host", "prefix", purity.alias("purity"), ((F.col("l") > 0) & (purity >= REJECT)).alias("rejected"))
    return done.select("host", "segments", "prefix").join(judged, ["host", "prefix"]).select("host", "segments", F.col("prefix").alias("template"), "purity", "rejected")


def judge(pages: DataFrame, rules=RULES) -> DataFrame:
    """Per page: page_id, host, path, rule, verdict, template."""
    host, path = split_url(F.col("url"))
    split = thin(pages, "page_id", "url").select("page_id", host.alias("host"), path.alias("path"))
    rows = split.withColumn("fit", match_rules(F.col("host"), F.col("path"), rules)).select("page_id", "host", "path", "fit.rule", "fit.verdict", _segments(F.col("path")).alias("segments"))
    verdicts = stage(template_verdicts(rows), "verdicts")
    side = F.broadcast(verdicts) if verdicts.count() <= BROADCAST_TEMPLATES else verdicts
    return rows.join(side, ["host", "segments"], "left").select("page_id", "host", "path", "rule", F.coalesce("verdict", F.when(F.col("rejected"), "block").otherwise("allow")).alias("verdict"), "template")


def op4_url_filter(spark, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))


#: Levels that the SQL twin spells out; deeper paths than the tables have.
_SQL_LEVELS = 4


def _oracle() -> str:
    names = [f"s{i + 1}" for i in range(_SQL_LEVELS)]
    fits = ", ".join(
        f"CASE WHEN (host = '{r[: r.index('/')]}' OR ends_with(host, '.{r[: r.index('/')]}')) AND starts_with(path, '{r[r.index('/') :]}') THEN {{'size': {len(r)}, 'rule': '{r}', 'verdict': '{v}'}} END" for r, v in RULES
    )
    shaped = r"list_transform(list_filter(string_split(path, '/'), lambda s: s <> ''), lambda s: regexp_replace(regexp_replace(s, '\b[0-9a-f]{12,}\b', '{x}', 'g'), '[0-9]+', '{n}', 'g'))"
    sql = rf"""
WITH cut AS (SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN url[instr(url, '://') + 3:] ELSE '' END AS rest FROM pages),
split AS (SELECT page_id, translate(regexp_extract(coalesce(rest, ''), '^[^/?#]*'), '{_CAPITALS}', '{_SMALL}') AS host,
  regexp_extract(coalesce(rest, ''), '^[^/?#]*([^?#]*)', 1) AS path FROM cut),
fitted AS (SELECT *, list_max(list_filter([{fits}], lambda f: f IS NOT NULL)) AS fit, {shaped} AS parts FROM split),
rows AS (SELECT page_id, host, path, fit.rule AS rule, fit.verdict AS verdict,
  {", ".join(f"coalesce(parts[{i + 1}], '') AS {n}" for i, n in enumerate(names))}, CASE WHEN len(parts) > {_SQL_LEVELS} THEN '**' ELSE '' END AS tail FROM fitted),
tree0 AS (SELECT host, {", ".join(names)}, tail, count(*) AS n, count(verdict) AS labelled, count(*) FILTER (verdict = 'block') AS blocked FROM rows GROUP BY ALL)"""
    parent = ["host"]
    for level in range(1, _SQL_LEVELS + 1):
        on, own = ", ".join(parent), f"s{level}"
        sql += f""",
b{level} AS (SELECT {on}, {own}, sum(n) AS bn, sum(labelled) AS bl, sum(blocked) AS bb FROM tree{level - 1} GROUP BY ALL),
p{level} AS (SELECT {on}, count(*) FILTER ({own} <> '') AS kinds, sum(bn) AS pn, sum(bl) AS pl, sum(bb) AS pb FROM b{level} GROUP BY ALL),
n{level} AS (SELECT {on}, {own}, CASE WHEN {own} = '' THEN '' WHEN kinds >= {VARIED_KINDS} AND kinds >= {VARIED_SHARE}::DOUBLE * pn THEN '*'
  WHEN bl >= {LEAST_LABELLED} AND pl - bl >= {LEAST_LABELLED} AND (abs(bb / bl - (pb - bb) / (pl - bl)) = 0
    OR abs(bb / bl - (pb - bb) / (pl - bl)) < {SAME_Z}::DOUBLE * sqrt((pb / pl) * (1 - pb / pl) * (1.0::DOUBLE / bl + 1.0::DOUBLE / (pl - bl)))) THEN '~' ELSE {own} END AS t{level}
  FROM b{level} JOIN p{level} USING ({on})),
tree{level} AS (SELECT * FROM tree{level - 1} JOIN n{level} USING ({on}, {own}))"""
        parent.append(f"t{level}")
    on, last = ", ".join(parent), f"tree{_SQL_LEVELS}"
    template = "host || " + " || ".join(f"CASE WHEN {t} = '' THEN '' ELSE '/' || {t} END" for t in parent[1:]) + " || CASE WHEN tail = '' THEN '' ELSE '/**' END"
    return sql + f""",
prior AS (SELECT coalesce(sum(blocked) / sum(labelled), 0) AS share FROM tree0),
sums AS (SELECT {on}, tail, sum(labelled) AS l, sum(blocked) AS b FROM {last} GROUP BY ALL),
judged AS (SELECT {on}, tail, l > 0 AND (b + {WEIGHT}::DOUBLE * share) / (l + {WEIGHT}::DOUBLE) >= {REJECT} AS rejected FROM sums, prior)
SELECT page_id, host, path, rule, coalesce(verdict, CASE WHEN rejected THEN 'block' ELSE 'allow' END) AS verdict, {template} AS template
FROM rows JOIN {last} USING (host, {", ".join(names)}, tail) JOIN judged USING ({on}, tail)"""


ORACLE = {"op4_url_filter": _oracle()}
