r"""Url filtering by association rules, in DataFrame operations and Spark's FP-growth only.

Listed rules (host, path) come first: a rule fits its host and all subdomains, if the url's path starts with the rule's;
the longest fitting rule wins. A url that no listed rule fits is judged by mined rules.

Labels to learn from: where a listed rule fits, its verdict, so that mining carries listed rules over to urls like theirs;
elsewhere the label of the document with the page's number (toxic = 1 or quality = 0 is bad). A page with neither teaches nothing.

Mining: a url's tokens are its host's labels, path segments and query keys, each marked by where it stands. FP-growth finds
the token combinations of at least `MIN_PAGES` bad pages, whatever the number of labelled ones, and the
association rules to the label "bad" are pruned by confidence, `MIN_CONFIDENCE`. Rules are minimal: none holds another one. So
a token that is a rule by itself needs no combinations and leaves the item sets; so do tokens on too few bad pages to be in any rule.
All tokens of a url count. Tokens that always come together are one item, so a long run of them is no burden.

Matching: an inverted index has each rule under its rarest token. A url's tokens look up rules there, and a rule fires if
the url has all its tokens; the most confident one is told, then the one of fewest tokens, then the first by name. A token that is on
most pages, like a top-level domain, is never the rarest of a rule unless it stands alone, so hot tokens look up next to nothing.

Defined cases: null urls and urls without "://" have empty host and path, no rule, and are allowed; what follows a later "://" is
part of the rest; repeated rows stay, and teach each by itself;
without labelled pages, or without frequent combinations, all urls that no listed rule fits are allowed; an empty table gives
an empty result; urls may be of any length; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import _shared

# The rules of the contract, as (host, path, verdict).
LISTED = (
    ("com", "/", "allow"),
    ("example.com", "/en/", "block"),
    ("www.example.com", "/en/", "allow"),
    ("net", "/es/", "block"),
    ("net", "/fr/", "block"),
)
MIN_CONFIDENCE = 0.9
MIN_PAGES = 20  # at every size of the input
BAD = "label:bad"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _rest(url: Column) -> Column:
    """What follows the first "://"; null if there is none."""
    at = F.instr(url, "://")
    return F.when(at > 0, F.substring(url, at + 3, F.length(url)))


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(_rest(url), "^[^/?#]*", 0), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(_rest(url), "^[^/?#]*(/[^?#]*)", 1), F.lit(""))


def listed_rule(host: Column, path: Column, rules=LISTED) -> tuple[Column, Column]:
    """(rule, verdict) of the longest listed rule that fits, else nulls. Ties go to the one listed first."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0]) + len(r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, v).otherwise(verdict)
    return rule, verdict


def tokens_of(url: Column) -> Column:
    """Distinct tokens of a url: host labels, path segments, query keys, all of them."""
    part = lambda mark, items: F.transform(F.filter(items, lambda x: x != ""), lambda x: F.concat(F.lit(mark), x))
    query = F.regexp_extract(_rest(url), r"^[^?#]*\?([^#]*)", 1)
    keys = F.transform(F.split(query, "&"), lambda x: F.substring_index(x, "=", 1))
    found = F.concat(part("host:", F.split(host_of(url), r"\.")), part("path:", F.split(path_of(url), "/")), part("key:", keys))
    return F.coalesce(F.array_distinct(found), F.array().cast("array<string>"))


def frequent(labelled: DataFrame, min_pages: int) -> DataFrame:
    """(token, class, n, n_bad) of the tokens on `min_pages` bad pages or more: no other can be in a rule.

    Tokens on the same labelled pages are of one class, named by its first token, so that a long run of tokens that always
    come together doesn't make FP-growth count all its subsets. labelled: (row_key, tokens, bad).
    """
    each = labelled.select(F.explode("tokens").alias("token"), "bad", F.xxhash64("row_key").alias("h1"), F.xxhash64(F.lit(1), "row_key").alias("h2"))
    seen = each.groupBy("token").agg(F.count_if("bad").alias("n_bad"), F.count("*").alias("n"), F.bit_xor("h1").alias("h1"), F.bit_xor("h2").alias("h2"))
    seen = _shared.written(seen.where(F.col("n_bad") >= min_pages), "frequent")
    first = seen.groupBy("n", "h1", "h2").agg(F.min("token").alias("class"))
    return seen.join(first, ["n", "h1", "h2"]).select("token", "class", "n", "n_bad")


RULES = "rule string, tokens array<string>, confidence double, support double"


def mined(labelled: DataFrame, min_pages: int = MIN_PAGES, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """(rule, tokens, confidence, support) from labelled urls (row_key, tokens, bad): minimal token combinations that tell a bad page."""
    from pyspark.ml.fpm import FPGrowth

    spark = labelled.sparkSession
    total = labelled.count()
    known = _shared.written(frequent(labelled, min_pages), "classes").withColumn("confidence", F.col("n_bad") / F.col("n"))
    single = known.where(F.col("confidence") >= min_confidence)
    single = single.select(F.col("token").alias("rule"), F.array("token").alias("tokens"), "confidence", (F.col("n_bad") / F.lit(max(total, 1))).alias("support"))
    classes = known.where(F.col("confidence") < min_confidence).select("token", "class")
    if not classes.take(1):
        return single
    own = labelled.select("row_key", "bad", F.explode("tokens").alias("token")).join(classes, "token")
    own = own.groupBy("row_key", "bad").agg(F.collect_set("class").alias("tokens"))
    items = _shared.written(own.select(F.when(F.col("bad"), F.array_append("tokens", F.lit(BAD))).otherwise(F.col("tokens")).alias("items")), "items")
    n = items.count()
    # half a page less, so that rounding of the share never asks for one page more
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (min_pages - 0.5) / n), minConfidence=min_confidence).fit(items)
    rules = model.associationRules.where(F.array_contains("consequent", BAD)).select(F.array_sort("antecedent").alias("tokens"), "confidence", (F.col("support") * n / total).alias("support"))
    rules = _shared.written(rules.withColumn("rule", F.concat_ws(" ", "tokens")), "rules")
    # a rule that holds another one adds nothing; those it may hold are looked up under the token that fewest rules hold
    each = rules.select("rule", F.col("tokens").alias("whole"), F.size("tokens").alias("n"), F.explode("tokens").alias("token"))
    small = index_of(rules, each.groupBy("token").agg(F.count("*").alias("pages")))
    small = small.select("token", F.col("tokens").alias("part"), F.size("tokens").alias("m"))
    held = each.join(small, "token").where("m < n").where(F.size(F.array_except("part", "whole")) == 0)
    rules = rules.join(held.select("rule").distinct(), "rule", "left_anti")
    # each class stands for its tokens: a rule for every choice of one token of each of its classes
    members = classes.groupBy("class").agg(F.collect_list("token").alias("members"))
    placed = rules.select("rule", "confidence", "support", F.posexplode("tokens").alias("at", "class")).join(members, "class")
    placed = placed.groupBy("rule", "confidence", "support").agg(F.sort_array(F.collect_list(F.struct("at", "members"))).alias("placed"))
    start = F.array(F.array().cast("array<string>"))
    chosen = F.aggregate("placed", start, lambda acc, p: F.flatten(F.transform(acc, lambda x: F.transform(p["members"], lambda t: F.array_append(x, t)))))
    out = placed.select("confidence", "support", F.explode(chosen).alias("tokens")).withColumn("tokens", F.array_sort("tokens"))
    return single.unionByName(out.select(F.concat_ws(" ", "tokens").alias("rule"), "tokens", "confidence", "support"))


def index_of(rules: DataFrame, frequency: DataFrame) -> DataFrame:
    """(token, rule, tokens, confidence): each rule once, under its rarest token."""
    each = rules.select("rule", "tokens", "confidence", F.explode("tokens").alias("token")).join(frequency, "token")
    rarest = F.min(F.struct("pages", "token")).alias("r")
    return each.groupBy("rule").agg(rarest, F.first("tokens").alias("tokens"), F.first("confidence").alias("confidence")).select(F.col("r.token").alias("token"), "rule", "tokens", "confidence")


def blocked(pages: DataFrame, index: DataFrame) -> DataFrame:
    """(row_key, mined_rule) of the urls that a mined rule fits: the most confident, then the shortest, then the first by name."""
    looked = pages.select("row_key", "tokens", F.explode("tokens").alias("token")).join(index.withColumnRenamed("tokens", "needs"), "token")
    fits = looked.where(F.size(F.array_except("needs", "tokens")) == 0)
    order = F.struct((-F.col("confidence")).alias("c"), F.size("needs").alias("k"), "rule")
    return fits.groupBy("row_key").agg(F.min(order).alias("best")).select("row_key", F.col("best.rule").alias("mined_rule"))


def judged(pages: DataFrame, labels: DataFrame, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id, host, path, rule, verdict, mined_rule) per row of pages; the mined rule that fits is told of listed urls too. labels: (id, bad)."""
    url = F.col(url_col)
    rows = pages.select(F.col(id_col).alias("id"), host_of(url).alias("host"), path_of(url).alias("path"), url.alias("url"))
    rule, verdict = listed_rule(F.col("host"), F.col("path"))
    rows = rows.withColumn("rule", rule).withColumn("listed", verdict)
    tokened = rows.withColumn("tokens", tokens_of(F.col("url")))
    told = labels.where("id is not null").groupBy(F.col("id").alias("label_id")).agg(F.max("bad").alias("label_bad"))
    known = tokened.join(told, F.col("id") == F.col("label_id"), "left").withColumn("bad", F.coalesce(F.col("listed") == "block", "label_bad"))
    known = known.where("bad is not null").select(F.monotonically_increasing_id().alias("row_key"), "tokens", "bad")
    rules = _shared.written(mined(_shared.written(known, "labelled")), "rules")
    if not rules.take(1):
        return rows.select("id", "host", "path", "rule", F.coalesce("listed", F.lit("allow")).alias("verdict"), F.lit(None).cast("string").alias("mined_rule"))
    needed = rules.select(F.explode("tokens").alias("token")).distinct()
    frequency = tokened.select(F.explode("tokens").alias("token")).join(needed, "token", "left_semi").groupBy("token").agg(F.count("*").alias("pages"))
    # urls alike are judged once, so a url that is everywhere is looked up once
    urls = tokened.select(F.col("url").alias("row_key"), "tokens").distinct()
    found = blocked(urls, index_of(rules, frequency))
    out = rows.join(found, rows.url == found.row_key, "left")
    return out.select("id", "host", "path", "rule", F.coalesce("listed", F.when(F.col("mined_rule").isNotNull(), "block").otherwise("allow")).alias("verdict"), "mined_rule")


def op3_url_rules(spark, sf_dir: str) -> DataFrame:
    """Host, path, listed rule and verdict of every page, and the mined rule that fits it."""
    labels = _shared.table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.coalesce((F.col("toxic") == 1) | (F.col("quality") == 0), F.lit(False)).alias("bad"))
    out = judged(_shared.table(spark, sf_dir, "pages").select("page_id", "url"), labels)
    return out.select(F.col("id").alias("page_id"), "host", "path", "rule", "verdict", "mined_rule")


def _listed_sql(what: int) -> str:
    longest = sorted(LISTED, key=lambda r: -len(r[0]) - len(r[1]))
    return "CASE " + " ".join(f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{(h + p, v)[what]}'" for h, p, v in longest) + " END"


#: The same by counting every combination of the tokens of each labelled url that may be in a rule.
OP3_SQL = rf"""
WITH cut AS (SELECT row_number() OVER () AS r, page_id, url, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) END AS rest FROM pages),
parts AS (
  SELECT r, page_id, coalesce(translate(regexp_extract(rest, '^[^/?#]*'), '{UPPER}', '{LOWER}'), '') AS host,
    coalesce(regexp_extract(rest, '^[^/?#]*(/[^?#]*)', 1), '') AS path, coalesce(regexp_extract(rest, '^[^?#]*\?([^#]*)', 1), '') AS query
  FROM cut),
urls AS (
  SELECT *, {_listed_sql(0)} AS rule, {_listed_sql(1)} AS listed,
    list_distinct(list_concat(
      list_transform(list_filter(string_split(host, '.'), lambda x: x <> ''), lambda x: 'host:' || x),
      list_transform(list_filter(string_split(path, '/'), lambda x: x <> ''), lambda x: 'path:' || x),
      list_transform(list_filter(list_transform(string_split(query, '&'), lambda x: split_part(x, '=', 1)), lambda x: x <> ''), lambda x: 'key:' || x))) AS tokens
  FROM parts),
told AS (SELECT doc_id, bool_or(coalesce(toxic = 1 OR quality = 0, false)) AS bad FROM labels GROUP BY doc_id),
known AS (
  SELECT r, tokens, coalesce(listed = 'block', t.bad) AS bad FROM urls LEFT JOIN told t ON page_id = doc_id WHERE coalesce(listed = 'block', t.bad) IS NOT NULL),
each AS (SELECT r, bad, unnest(tokens) AS token FROM known),
frequent AS (SELECT token, count(*) AS n, count(*) FILTER (bad) AS n_bad FROM each GROUP BY token HAVING count(*) FILTER (bad) >= {MIN_PAGES}),
own AS (
  SELECT r, bad, list_sort(list(token)) AS t FROM each JOIN frequent USING (token) WHERE n_bad / n < {MIN_CONFIDENCE} GROUP BY r, bad),
combined AS (SELECT bad, list_filter(t, lambda x, i: (m >> (i - 1)) & 1 = 1) AS s FROM (SELECT bad, t, unnest(range(1, 1 << len(t))) AS m FROM own)),
several AS (
  SELECT s, count(*) FILTER (bad) / count(*) AS confidence FROM combined WHERE len(s) > 1 GROUP BY s
  HAVING count(*) FILTER (bad) >= {MIN_PAGES} AND count(*) FILTER (bad) / count(*) >= {MIN_CONFIDENCE}),
rules AS (
  SELECT [token] AS s, n_bad / n AS confidence FROM frequent WHERE n_bad / n >= {MIN_CONFIDENCE}
  UNION ALL SELECT s, confidence FROM several a WHERE NOT EXISTS (SELECT 1 FROM several b WHERE len(b.s) < len(a.s) AND list_has_all(a.s, b.s))),
fits AS (
  SELECT r, array_to_string(s, ' ') AS mined_rule, row_number() OVER (PARTITION BY r ORDER BY confidence DESC, len(s), array_to_string(s, ' ')) AS place
  FROM urls JOIN rules ON list_has_all(tokens, s))
SELECT page_id, host, path, rule, coalesce(listed, CASE WHEN mined_rule IS NOT NULL THEN 'block' ELSE 'allow' END) AS verdict, mined_rule
FROM urls LEFT JOIN (SELECT * FROM fits WHERE place = 1) f USING (r)
"""
