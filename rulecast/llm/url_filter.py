"""URL filters: fixed rules by host and path, and association rules mined by FP-growth.

A page's tokens are its scheme, host labels, path segments (digits as #), query keys and fragment. FP-growth finds the token combinations that go
with blocked pages among the labelled ones; combinations with enough support and confidence are kept. An inverted
index, each combination under its rarest token, finds those that a page's tokens hold. All of it is DataFrame and MLlib code inside the JVM.

Pages have no labels of their own. The number that a path names is taken for a document's, whose label the page gets; in the given tables that link tells nothing
about urls (the share of bad pages is alike on every host), and then no combination passes the test against chance and the fixed rules decide alone.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: (verdict, rule): fixed values of the rule list.
RULES = (("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/"))
LABEL = "=block"


def host_path(url: str = "url") -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null or where :// is missing."""
    rest = f"case when locate('://', {url}) > 0 then substr({url}, locate('://', {url}) + 3) else '' end"
    host = f"regexp_extract({rest}, '^[^/?#]*', 0)"
    lower = f"translate({host}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    path = f"regexp_extract(substr({rest}, length({host}) + 1), '^[^?#]*', 0)"
    return F.expr(lower), F.expr(path)


def fixed(host: Column, path: Column, rules: tuple[tuple[str, str], ...] = RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, else null."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for v, r in sorted(rules, key=lambda x: (len(x[1]), x[1])):
        name, _, at = r.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + at)
        rule, verdict = F.when(fits, F.lit(r)).otherwise(rule), F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def tokens(url: str = "url", host: str = "host", path: str = "path") -> Column:
    """Distinct tokens in order; null urls have none."""
    u = f"coalesce({url}, '')"
    query = f"regexp_extract({u}, '[?]([^#]*)', 1)"
    parts = [
        f"array(concat('s:', regexp_extract({u}, '^([a-z]+)://', 1)))",
        f"transform(split({host}, '[.]'), x -> concat('h:', x))",
        f"transform(split({path}, '/'), x -> concat('p:', regexp_replace(x, '[0-9]+', '#')))",
        f"transform(split({query}, '&'), x -> concat('q:', regexp_extract(x, '^[^=]*', 0)))",
        f"array(concat('f:', regexp_extract({u}, '#(.*)$', 1)))",
    ]
    return F.expr(f"array_sort(array_distinct(filter(concat({', '.join(parts)}), x -> length(x) > 2)))")


def document_number(path: str = "path") -> Column:
    """The first number that begins a path segment."""
    return F.expr(f"try_cast(regexp_extract({path}, '/([0-9]+)', 1) as bigint)")


def mine(labelled: DataFrame, least_share: float = 0.0005, least_count: int = 5, least_confidence: float = 0.6, chance: float = 0.05) -> DataFrame:
    """(antecedent, confidence, n): token combinations that go with label true, from (tokens, bad).

    Support is at least least_count pages and least_share of them. A combination must also be unlikely by chance: of n pages with it, a share c as high as
    seen among pages of which p are bad has a probability of at most exp(-n KL(c, p)) (Chernoff), and that, times the number of combinations with
    enough support, mustn't exceed `chance`. Labels that say nothing about urls thus give no rules.
    """
    from pyspark.ml.fpm import FPGrowth

    spark = labelled.sparkSession
    empty = spark.createDataFrame([], "antecedent array<string>, confidence double, n long")
    rows = labelled.where("bad is not null and size(tokens) > 0")
    seen = rows.agg(F.count("*").alias("total"), F.count_if("bad").alias("bad")).first()
    total = seen["total"]
    if not seen["bad"]:
        return empty
    items = rows.select(F.when(F.col("bad"), F.concat("tokens", F.array(F.lit(LABEL)))).otherwise(F.col("tokens")).alias("items"))
    least = max(least_count, int(-(-least_share * total // 1)))
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, max(0.0, (least - 0.5) / total)), minConfidence=least_confidence).fit(items)
    tested = model.freqItemsets.where(F.array_contains("items", LABEL) & (F.size("items") > 1)).count()
    rules = model.associationRules.where(F.element_at("consequent", 1) == LABEL).select(F.array_sort("antecedent").alias("antecedent"), "confidence", F.round(F.col("support") * total).cast("long").alias("n"))
    c, p = F.col("confidence"), seen["bad"] / total
    if p == 1:
        return rules.where("false")
    rest = F.when(c < 1, (1 - c) * F.log((1 - c) / (1 - p))).otherwise(F.lit(0.0))
    surprise = F.round(F.col("n") / c) * (c * F.log(c / p) + rest)
    return rules.where((c > p) & (surprise >= math.log(max(1, tested) / chance)))


def matched(pages: DataFrame, rules: DataFrame) -> DataFrame:
    """(tokens, confidence): for each distinct token set that holds a rule's tokens, the highest confidence. pages: column tokens."""
    sets = pages.select("tokens").where("size(tokens) > 0").distinct()
    each = sets.select("tokens", F.explode("tokens").alias("token"))
    often = each.groupBy("token").count()
    index = rules.withColumn("r", F.xxhash64("antecedent")).select("r", "antecedent", "confidence", F.explode("antecedent").alias("token")).join(often, "token", "left")
    # each rule under the token that the fewest sets hold
    index = index.groupBy("r", "antecedent", "confidence").agg(F.min_by("token", F.struct(F.coalesce("count", F.lit(0)), F.col("token"))).alias("token"))
    hits = each.join(index, "token").where(F.size(F.array_except("antecedent", "tokens")) == 0)
    return hits.groupBy("tokens").agg(F.max("confidence").alias("confidence"), F.count("*").alias("n_rules"))


def judged(pages: DataFrame, labels: DataFrame, **options: float) -> DataFrame:
    """page_id, host, path, rule, verdict, confidence of every page.

    The fixed rules come first; other pages are blocked where a mined combination holds. A page is labelled by the labelled document whose number its
    path names: bad if its quality is 0 or it is toxic. Null urls have empty host and path and are allowed. Repeated rows each get their row.
    """
    host, path = host_path()
    p = pages.select("page_id", "url", host.alias("host"), path.alias("path"))
    p = p.select("page_id", "host", "path", tokens().alias("tokens"), document_number().alias("number"))
    bad = labels.where("doc_id is not null").groupBy("doc_id").agg(F.max((F.col("quality") == 0) | (F.col("toxic") == 1)).alias("bad"))
    known = p.where("number is not null").join(bad, F.col("number") == F.col("doc_id")).select("tokens", "bad")
    found = matched(p, mine(known, **options))
    rule, verdict = fixed(F.col("host"), F.col("path"))
    out = p.join(found, "tokens", "left")
    return out.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(verdict, F.when(F.col("confidence").isNotNull(), "block").otherwise("allow")).alias("verdict"), "confidence")


#: DuckDB SQL for the same verdicts; it counts every combination of each labelled page's tokens.
SQL = r"""
WITH u AS (SELECT page_id, url, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT page_id, coalesce(url, '') AS url, rest, regexp_extract(rest, '^[^/?#]*', 0) AS raw FROM u),
p AS (SELECT page_id, url, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*', 0) AS path FROM h),
t AS (SELECT page_id, host, path, TRY_CAST(regexp_extract(path, '/([0-9]+)', 1) AS BIGINT) AS number,
        list_sort(list_distinct(list_filter(list_concat(
          ['s:' || regexp_extract(url, '^([a-z]+)://', 1)],
          list_transform(string_split(host, '.'), lambda x: 'h:' || x),
          list_transform(string_split(path, '/'), lambda x: 'p:' || regexp_replace(x, '[0-9]+', '#', 'g')),
          list_transform(string_split(regexp_extract(url, '[?]([^#]*)', 1), '&'), lambda x: 'q:' || regexp_extract(x, '^[^=]*', 0)),
          ['f:' || regexp_extract(url, '#(.*)$', 1)]), lambda x: length(x) > 2))) AS tokens FROM p),
b AS (SELECT doc_id, max(CASE WHEN quality = 0 OR toxic = 1 THEN 1 ELSE 0 END) AS bad FROM labels GROUP BY doc_id),
k AS (SELECT tokens, bad FROM t JOIN b ON number = doc_id WHERE len(tokens) > 0),
n AS (SELECT greatest(5, CAST(ceil(0.0005 * count(*)) AS BIGINT)) AS least FROM k),
m AS (SELECT list_filter(tokens, lambda x, i: (mask >> CAST(i - 1 AS INTEGER)) & 1 = 1) AS antecedent, bad FROM (SELECT tokens, bad, unnest(range(1, 1 << CAST(len(tokens) AS INTEGER))) AS mask FROM k)),
e AS (SELECT antecedent, count(*) AS n, sum(bad) / CAST(count(*) AS DOUBLE) AS confidence FROM m GROUP BY antecedent HAVING sum(bad) >= (SELECT least FROM n)),
q AS (SELECT (SELECT avg(bad) FROM k) AS p, (SELECT count(*) FROM e) AS tested),
r AS (SELECT antecedent, confidence FROM e, q WHERE confidence >= 0.6 AND confidence > p AND p < 1
        AND n * (confidence * ln(confidence / p) + CASE WHEN confidence < 1 THEN (1 - confidence) * ln((1 - confidence) / (1 - p)) ELSE 0 END) >= ln(tested / 0.05)),
f AS (SELECT s.tokens, max(confidence) AS confidence FROM (SELECT DISTINCT tokens FROM t) s JOIN r ON list_has_all(s.tokens, r.antecedent) GROUP BY s.tokens),
x AS (SELECT page_id, host, path, confidence, CASE
        WHEN (host = 'www.example.com' OR ends_with(host, '.www.example.com')) AND starts_with(path, '/en/') THEN 'www.example.com/en/'
        WHEN (host = 'example.com' OR ends_with(host, '.example.com')) AND starts_with(path, '/en/') THEN 'example.com/en/'
        WHEN (host = 'net' OR ends_with(host, '.net')) AND starts_with(path, '/es/') THEN 'net/es/'
        WHEN (host = 'net' OR ends_with(host, '.net')) AND starts_with(path, '/fr/') THEN 'net/fr/'
        WHEN (host = 'com' OR ends_with(host, '.com')) AND starts_with(path, '/') THEN 'com/' END AS rule FROM t LEFT JOIN f USING (tokens))
SELECT page_id, host, path, rule, CASE WHEN rule IN ('com/', 'www.example.com/en/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block' WHEN confidence IS NOT NULL THEN 'block' ELSE 'allow' END AS verdict, confidence FROM x
"""
