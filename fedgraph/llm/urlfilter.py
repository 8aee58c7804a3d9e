"""URL filtering by explicit rules and by mined association rules.

Explicit rules name a host and a path prefix; a rule fits its host and all
subdomains, the longest that fits wins. Hosts are looked up by their suffixes,
each a key of a join, so the rule list may be long.

Other urls are judged by association: FP-growth mines the combinations of url
tokens (host labels, path words, query keys) among labelled pages, together
with the label. Two steps before keep the combinations few, as their number doubles with each token of a hot url: tokens that
fewer bad pages hold than a rule needs are left out (no rule can have them), and tokens that are on the same labelled
pages are one, a class, as they make the same rules. Urls of more than ``width`` classes are left out of the FP-growth;
the combinations that such a url holds are searched level by level instead, counted over all labelled pages, and only those are grown
that are no rule yet and on fewer pages than each of their parts. That finds every shortest rule, and the others
match no further url. A rule ``classes => bad`` stays if its bad pages (a number of rows, not a
share of them) and its confidence reach their bounds, its lift is over 1 and no shorter
rule within it is as confident. An inverted index from a rule's rarest class to the rule
matches all pages at once: a rule matches if each of its classes has a token in the url. Urls with the same
set of tokens are matched once, so a hot host costs no more than another.

Defined cases: a url that is null or has no ``://`` has an empty host and path,
no token, and is allowed; pages without a label are no transactions; without
labelled pages there are no mined rules; equal-length rules can't both fit, but
for one rule listed twice, where block wins; further columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import stored

#: Fixed values: (verdict, host, path).
RULES = [("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/")]
BAD = "label:bad"
#: Classes of one url up to which FP-growth mines their combinations.
WIDTH = 10


def host_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substring_index(url, "://", 1)).otherwise(F.lit(None))
    tail = F.substr(url, F.length(rest) + 4)
    host = F.regexp_extract(tail, r"^([^/?#]*)", 1)
    return F.coalesce(F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substring_index(url, "://", 1)).otherwise(F.lit(None))
    tail = F.substr(url, F.length(rest) + 4)
    return F.coalesce(F.regexp_extract(tail, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def tokens_of(url: Column, host: Column, path: Column) -> Column:
    """The distinct tokens of a url: labels of its host, words of its path, keys of its query."""
    has = lambda x: x != ""
    tag = lambda t, xs: F.transform(F.filter(xs, has), lambda x: F.concat(F.lit(t), x))
    query = F.regexp_extract(F.coalesce(url, F.lit("")), r"\?([^#]*)", 1)
    keys = F.transform(F.split(query, "&"), lambda x: F.substring_index(x, "=", 1))
    words = F.split(F.lower(path), r"[/._-]+")
    words = F.transform(words, lambda x: F.when(x.rlike("^[0-9]+$"), F.lit("<number>")).otherwise(x))
    hosts = F.concat(F.split(host, r"\."), F.flatten(F.transform(F.filter(F.split(host, r"\."), lambda x: x.contains("-")), lambda x: F.split(x, "-"))))
    return F.array_sort(F.array_distinct(F.concat(tag("host:", hosts), tag("path:", words), tag("key:", keys))))


def rule_verdicts(pages: DataFrame, rules: list[tuple[str, str, str]]) -> DataFrame:
    """(url_key, rule, rule_verdict): the longest rule that fits each distinct (host, path)."""
    spark = pages.sparkSession
    table = spark.createDataFrame([(h + p, h, p, v) for v, h, p in rules], "rule string, rule_host string, rule_path string, rule_verdict string")
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    keys = pages.select("host", "path").distinct().withColumn("suffix", F.explode(suffixes))
    hit = keys.join(table, (F.col("suffix") == F.col("rule_host")) & F.startswith("path", F.col("rule_path")))
    best = F.max(F.struct(F.length("rule").alias("n"), (F.col("rule_verdict") == "block").alias("block"), "rule", "rule_verdict"))
    return hit.groupBy("host", "path").agg(best.alias("best")).select("host", "path", "best.rule", "best.rule_verdict")


def _keyed(rules: DataFrame) -> DataFrame:
    """``rules`` with ``token``: the one of its tokens that the fewest rules hold, so no frequent token is a key of many."""
    held = rules.select("rid", F.explode("tokens").alias("t"))
    rare = held.join(held.groupBy("t").agg(F.count("*").alias("c")), "t").groupBy("rid").agg(F.min(F.struct("c", "t")).alias("least"))
    return rules.join(rare.select("rid", F.col("least.t").alias("token")), "rid")


def token_classes(rows: DataFrame, min_rows: int) -> DataFrame:
    """(token, rep, share): the tokens of ``min_rows`` bad rows or more; ``rep`` is the first of those on the same rows.

    ``rows`` has row (a number of its own), tokens and bad. Rows are compared by their number and two sums of hashes.
    """
    each = rows.select("row", "bad", F.explode("tokens").alias("token"))
    same = [F.count("*").alias("n"), F.sum(F.xxhash64("row").cast("decimal(38,0)")).alias("s"), F.bit_xor(F.xxhash64("row", F.lit(1))).alias("x")]
    found = each.groupBy("token").agg(*same, F.sum("bad").alias("b")).where(F.col("b") >= min_rows)
    reps = found.groupBy("n", "s", "x", "b").agg(F.collect_list("token").alias("all"))
    return reps.select(F.explode("all").alias("token"), F.array_min("all").alias("rep"), (F.col("b") / F.col("n")).alias("share"))


def in_classes(token_sets: DataFrame, classes: DataFrame) -> DataFrame:
    """(tkey, tokens): the classes of each distinct set of tokens, the most confident first."""
    each = token_sets.select("tkey", F.explode("tokens").alias("token")).join(classes, "token")
    reps = F.array_sort(F.collect_set(F.struct((-F.col("share")).alias("share"), F.col("rep"))))
    return each.groupBy("tkey").agg(reps.alias("reps")).select("tkey", F.col("reps.rep").alias("tokens"))


def match_parts(sets: DataFrame, parts: DataFrame) -> DataFrame:
    """(tkey): the parts, (tkey, tokens), that any of the sets holds whole."""
    index = _keyed(parts.withColumnRenamed("tkey", "rid")).select("token", "rid", F.col("tokens").alias("needs"))
    words = sets.select("tokens", F.explode("tokens").alias("token"))
    return words.join(index, "token").where(F.size(F.array_except("needs", "tokens")) == 0).select(F.col("rid").alias("tkey")).distinct()


def _wide_rules(items: DataFrame, width: int, min_confidence: float, min_rows: int, total: int, bads: int) -> DataFrame:
    """(tokens, confidence): the shortest rules among the combinations that a row of more than ``width`` classes holds.

    ``items`` has tokens, n and b: distinct sets of classes and their pages, all and bad. A combination isn't grown if it is a rule, if
    fewer than ``min_rows`` bad pages hold it, or if one of its parts is on the same pages: then so is what grows from it and from that part.
    """
    is_rule = (F.col("c") >= min_confidence) & (F.col("c") > bads / total)
    wide = (F.size("tokens") > width).cast("int").alias("wide")
    # (left, n, b, wide, some): a set's classes after the last of a combination that it holds
    grown = items.select(F.array_sort("tokens").alias("tokens"), "n", "b", wide).select("tokens", "n", "b", "wide", F.explode("tokens").alias("last"))
    grown = grown.select("tokens", "n", "b", "wide", "last", F.array("last").alias("some"))
    parts, found, k = None, [], 1
    while True:
        grown = stored(grown, "grown")
        level = grown.groupBy("some").agg(F.sum("n").alias("n"), F.sum("b").alias("b"), F.max("wide").alias("wide")).where((F.col("b") >= min_rows) & (F.col("wide") == 1))
        if parts is None:
            level = level.where(F.col("n") < total)
        else:
            without = F.transform("some", lambda x: F.array_except("some", F.array(x)))
            each = level.select("some", "n", F.explode(without).alias("part")).join(parts.select(F.col("some").alias("part"), F.col("n").alias("part_n")), "part")
            free = each.groupBy("some").agg(F.count("*").alias("k"), F.min(F.col("part_n") - F.col("n")).alias("less")).where((F.col("k") == k) & (F.col("less") > 0))
            level = level.join(free.select("some"), "some")
        level = stored(level.select("some", "n", "b", (F.col("b") / F.col("n")).alias("c")), "level")
        found.append(level.where(is_rule).select(F.col("some").alias("tokens"), F.col("c").alias("confidence")))
        parts, k = level.where(~is_rule), k + 1
        if parts.isEmpty():
            return reduce(lambda x, y: x.unionByName(y), found)
        if k == 2:  # classes that are rules alone, or on all pages, are in no longer one
            ones = parts.select(F.col("some")[0].alias("last"))
            kept = grown.join(ones, "last").groupBy("tokens", "n", "b", "wide").agg(F.array_sort(F.collect_list("last")).alias("own"))
            grown = kept.select(F.col("own").alias("tokens"), "n", "b", "wide").select("tokens", "n", "b", "wide", F.explode("tokens").alias("last"))
            grown = grown.select("tokens", "n", "b", "wide", "last", F.array("last").alias("some"))
        grown = grown.join(parts.select("some"), "some").select("tokens", "n", "b", "wide", "some", F.explode(F.filter("tokens", lambda x: x > F.col("last"))).alias("next"))
        grown = grown.select("tokens", "n", "b", "wide", F.col("next").alias("last"), F.concat("some", F.array("next")).alias("some"))


def _mine(rows: DataFrame, labels: DataFrame, min_confidence: float, min_rows: int, width: int) -> tuple[DataFrame, DataFrame]:
    """The pruned rules over classes of tokens, (rid, tokens, n, confidence, lift), and the classes; ``rows`` has page_id, tkey and tokens."""
    bad = (F.coalesce("toxic", F.lit(0)) == 1) | (F.coalesce("quality", F.lit(1)) == 0)
    marks = labels.where(F.col("toxic").isNotNull() | F.col("quality").isNotNull()).groupBy("doc_id").agg(F.max(bad.cast("int")).alias("bad"))
    known = rows.join(marks, F.col("page_id") == F.col("doc_id")).where(F.size("tokens") > 0)
    known = stored(known.select("tkey", "tokens", "bad", F.monotonically_increasing_id().alias("row")), "labelled")
    total, bads = known.agg(F.count("*"), F.coalesce(F.sum("bad"), F.lit(0))).first()
    classes = stored(token_classes(known, min_rows), "classes")
    if bads < min_rows:
        rules = rows.sparkSession.createDataFrame([], "tokens array<string>, confidence double, lift double")
    else:
        held = in_classes(known.select("tkey", "tokens").distinct(), classes)
        each = known.select("tkey", "bad").join(held, "tkey")
        items = stored(each.groupBy("tokens").agg(F.count("*").alias("n"), F.sum("bad").alias("b")), "items")
        wide = items.where(F.size("tokens") > width)
        rows_of = each.where(F.size("tokens") <= width)
        rows_of = rows_of.select(F.when(F.col("bad") == 1, F.concat("tokens", F.array(F.lit(BAD)))).otherwise(F.col("tokens")).alias("items"))
        # half a row less: the product with the number of rows is rounded up again
        model = FPGrowth(itemsCol="items", minSupport=min(1.0, (min_rows - 0.5) / max(rows_of.count(), 1))).fit(rows_of)
        sets = stored(model.freqItemsets.select(F.array_sort("items").alias("tokens"), "freq"), "sets")
        with_bad = sets.where(F.array_contains("tokens", BAD) & (F.size("tokens") > 1)).select(F.array_remove("tokens", BAD).alias("tokens"), F.col("freq").alias("bad_freq"))
        rules = with_bad.join(sets, "tokens").select("tokens", (F.col("bad_freq") / F.col("freq")).alias("confidence"))
        rules = rules.where((F.col("confidence") >= min_confidence) & (F.col("confidence") > bads / total))
        if not wide.isEmpty():  # what a wide url holds isn't counted whole above
            mixed = stored(rules.withColumn("tkey", F.md5(F.array_join("tokens", "\n"))), "mixed")
            whole = match_parts(wide.select("tokens"), mixed)
            rules = mixed.join(whole, "tkey", "left_anti").select("tokens", "confidence").unionByName(_wide_rules(items, width, min_confidence, min_rows, total, bads))
        rules = rules.withColumn("lift", F.col("confidence") / F.lit(bads / total))
    rules = stored(rules.withColumn("rid", F.xxhash64("tokens")).withColumn("n", F.size("tokens")), "rules")
    # a rule goes if one of its parts is a rule of at least its confidence
    part = _keyed(rules).select("token", F.col("tokens").alias("part"), F.col("n").alias("part_n"), F.col("confidence").alias("part_c"))
    inside = rules.select("rid", "tokens", "n", "confidence", F.explode("tokens").alias("token")).join(part, "token")
    beaten = inside.where("part_n < n AND part_c >= confidence AND size(array_except(part, tokens)) = 0").select("rid").distinct()
    return rules.join(beaten, "rid", "left_anti"), classes


def mine_rules(pages: DataFrame, labels: DataFrame, min_confidence: float = 0.5, min_rows: int = 20, width: int = WIDTH) -> DataFrame:
    """(tokens, n, confidence, lift): the pruned rules ``tokens => bad``; a rule of one class is listed for each token of it.

    ``pages`` has page_id and tokens. A page is bad if its label says toxic or of low quality. A rule needs
    ``min_rows`` bad pages, however many pages are labelled.
    """
    rules, classes = _mine(pages.withColumn("tkey", _tkey()), labels, min_confidence, min_rows, width)
    single = rules.where("n = 1").join(classes, F.col("rep") == F.col("tokens")[0])
    return single.select(F.array("token").alias("tokens"), "n", "confidence", "lift").unionByName(rules.where("n > 1").select("tokens", "n", "confidence", "lift"))


def match_rules(token_sets: DataFrame, rules: DataFrame) -> DataFrame:
    """(tkey): the distinct token sets that a rule matches, by an inverted index."""
    index = _keyed(rules).select("token", F.col("tokens").alias("needs"))
    words = token_sets.select("tkey", "tokens", F.explode("tokens").alias("token"))
    return words.join(index, "token").where(F.size(F.array_except("needs", "tokens")) == 0).select("tkey").distinct()


def _tkey() -> Column:
    return F.md5(F.array_join("tokens", "\n"))


def url_verdicts(pages: DataFrame, labels: DataFrame, rules: list[tuple[str, str, str]] | None = None, min_confidence: float = 0.5, min_rows: int = 20, width: int = WIDTH) -> DataFrame:
    """page_id, host, path, rule and verdict (allow or block) of every page."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"))
    rows = rows.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url")))
    rows = rows.withColumn("tokens", tokens_of(F.col("url"), F.col("host"), F.col("path")))
    rows = rows.withColumn("tkey", _tkey())
    mined, classes = _mine(rows, labels, min_confidence, min_rows, width)
    # stored, so that adaptive execution can split the joins of a url that very many pages have
    hit = stored(match_rules(in_classes(rows.select("tkey", "tokens").distinct(), classes), mined).withColumn("mined", F.lit(True)), "hit")
    fixed = stored(rule_verdicts(rows, RULES if rules is None else rules), "fixed")
    out = rows.join(fixed, ["host", "path"], "left").join(hit, "tkey", "left")
    verdict = F.coalesce("rule_verdict", F.when(F.col("mined"), "block").otherwise("allow"))
    return out.select("page_id", "host", "path", "rule", verdict.alias("verdict"))


#: The same by all subsets of the tokens of labelled pages; a page's tokens that can be in a rule are few.
ORACLE = r"""
WITH RECURSIVE u AS (
  SELECT page_id, url, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) END AS tail FROM pages
), p AS (
  SELECT page_id, url, coalesce(translate(regexp_extract(tail, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
         coalesce(regexp_extract(tail, '^[^/?#]*([^?#]*)', 1), '') AS path, regexp_extract(coalesce(url, ''), '\?([^#]*)', 1) AS query FROM u
), t AS (
  SELECT page_id, host, path, list_sort(list_distinct(
      list_transform(list_filter(string_split(host, '.') || flatten(list_transform(list_filter(string_split(host, '.'), lambda x: contains(x, '-')), lambda x: string_split(x, '-'))), lambda x: x <> ''), lambda x: 'host:' || x)
      || list_transform(list_filter(string_split_regex(lower(path), '[/._-]+'), lambda x: x <> ''), lambda x: 'path:' || CASE WHEN regexp_full_match(x, '[0-9]+') THEN '<number>' ELSE x END)
      || list_transform(list_filter(list_transform(string_split(query, '&'), lambda x: string_split(x, '=')[1]), lambda x: x <> ''), lambda x: 'key:' || x))) AS tokens
  FROM p
), marks AS (
  SELECT doc_id, max(CASE WHEN toxic = 1 OR quality = 0 THEN 1 ELSE 0 END) AS bad FROM labels WHERE toxic IS NOT NULL OR quality IS NOT NULL GROUP BY doc_id
), known AS (
  SELECT row_number() OVER () AS id, tokens, bad FROM t JOIN marks ON page_id = doc_id WHERE len(tokens) > 0
), often AS (
  SELECT token FROM (SELECT unnest(tokens) AS token, bad FROM known) GROUP BY token HAVING sum(bad) >= 20
), short AS (
  SELECT id, bad, list_sort(list_intersect(tokens, all_often)) AS few FROM known, (SELECT coalesce(list(token), []) AS all_often FROM often)
), subsets AS (
  SELECT id, bad, few, 0 AS last, CAST([] AS VARCHAR[]) AS items FROM short
  UNION ALL
  SELECT id, bad, few, k AS last, list_append(items, few[k]) FROM (SELECT *, unnest(range(last + 1, len(few) + 1)) AS k FROM subsets)
), rules AS (
  SELECT items, sum(bad) / count(*) AS confidence FROM subsets WHERE len(items) > 0 GROUP BY items
  HAVING sum(bad) >= 20 AND sum(bad) / count(*) >= 0.5 AND sum(bad) / count(*) > (SELECT sum(bad) / count(*) FROM known)
), pruned AS (
  SELECT items FROM rules r WHERE NOT EXISTS (SELECT 1 FROM rules s WHERE len(s.items) < len(r.items) AND s.confidence >= r.confidence AND list_has_all(r.items, s.items))
), fixed AS (
  SELECT page_id, max({'n': length(rh || rp), 'block': v = 'block', 'rule': rh || rp, 'v': v}) AS best
  FROM t, (VALUES ('block', 'net', '/'), ('allow', 'example.net', '/en/'), ('block', 'example.com', '/de/'), ('allow', 'org', '/fr/')) x(v, rh, rp)
  WHERE (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp) GROUP BY page_id
)
SELECT t.page_id, host, path, best['rule'] AS rule,
       coalesce(best['v'], CASE WHEN EXISTS (SELECT 1 FROM pruned WHERE list_has_all(tokens, items)) THEN 'block' ELSE 'allow' END) AS verdict
FROM t LEFT JOIN fixed ON fixed.page_id = t.page_id
"""
