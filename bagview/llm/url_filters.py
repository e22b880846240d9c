"""URL filters: listed rules, then association rules mined by Spark FP-growth, natively.

Listed rules are (verdict, host, path); a rule fits its host and every subdomain when the URL's
path starts with the rule's path, the longest rule wins. URLs that a listed rule decides are
the labelled ones. FP-growth mines combinations of URL tokens together with the label; rules
"tokens -> label" are pruned by support (a share and a number of URLs), by confidence, and when a shorter rule is as
confident. The remaining rules are matched by an inverted index from each rule's rarest token.
URLs that neither kind of rule decides are allowed.

The number of itemsets is exponential in the length of a URL, so what cannot change the rules stays out of the mining: tokens
that occur in exactly the same labelled URLs are one item (a URL holds it if it holds one of them), and a token whose labelled
URLs have one verdict only is a rule by itself, beside which every longer one is redundant. FP-growth mines the items most
informative about the verdict, as many as leave fewer labelled URLs than a rule needs with over ``most_items`` of them: all, if URLs are short. For each
combination with an item beyond these, ``improved`` looks for better rules with such an item by branch and bound on projected
tables: every combination gets its best rule, and ``most_items`` says only which of the two finds it.

Sizes: a token is frequent when at least ``min_support`` of the labelled URLs hold it, so their
number is at most (mean tokens of a URL) / ``min_support`` whatever the input; only these go
to the driver. URLs are reduced to their frequent tokens, and rules are matched once for each
distinct combination, so a host with a third of all rows is matched once; what was found is joined back salted. The search of
``improved`` stops where nothing can beat the best rule found; choosing the best set of tokens is NP-hard, so without such bounds it grows exponentially.

The best rule has the highest confidence, then the highest support; of equal ones block wins. Of rules equal in these, the tokens of any one are given.

Defined cases: a URL that is null or has no ``://`` has empty host and path, no rule and no
tokens (allowed); repeated rows are repeated; an empty table, or none labelled, gives no mined rules;
other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm.common import durable

#: Verdict, host and path of the listed rules.
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.translate(F.regexp_extract(rest, "^[^/?#]*", 0), UPPER, LOWER)
    return host, F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def listed(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule string, its verdict) of the longest fitting rule, else nulls."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1] + r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, F.lit(h + p)).otherwise(rule), F.when(fits, F.lit(kind)).otherwise(verdict)
    return rule, verdict


def url_tokens(url: Column, host: Column, path: Column) -> Column:
    """Distinct tokens: host labels, the last two labels, path parts with their place, query keys."""
    labels = F.filter(F.split(host, r"\."), lambda x: x != "")
    parts = F.filter(F.split(path, "/"), lambda x: x != "")
    keys = F.regexp_extract_all(F.coalesce(F.regexp_extract(url, r"\?([^#]*)", 1), F.lit("")), F.lit(r"(?:^|&)([^=&]+)"), F.lit(1))
    return F.array_distinct(
        F.concat(
            F.transform(labels, lambda x: F.concat(F.lit("host:"), x)),
            F.when(F.size(labels) > 1, F.array(F.concat(F.lit("site:"), F.array_join(F.slice(labels, -2, 2), ".")))).otherwise(F.array().cast("array<string>")),
            F.transform(parts, lambda x, i: F.concat(F.lit("part"), F.least(i, F.lit(3)).cast("string"), F.lit(":"), x)),
            F.transform(keys, lambda x: F.concat(F.lit("key:"), x)),
        )
    )


RULE = "antecedent:array<string>,verdict:string,confidence:double,support:double"
SALTS = 16


@dataclass
class Items:
    """The frequent tokens: how many labelled URLs hold each, and the token that stands for it.

    ``order`` has the items with both verdicts, the ``beyond`` ones that FP-growth did not mine first. ``need`` of the ``rows`` labelled URLs must support a rule.
    """

    count: dict[str, int]
    named: dict[str, str]
    order: list[str] = field(default_factory=list)
    beyond: int = 0
    need: int = 1
    rows: int = 0


def frequent_tokens(labelled: DataFrame, least: float) -> list:
    """token, n, n_block and two fingerprints of the URLs that hold it, for tokens of at least ``least`` URLs."""
    row = [F.xxhash64(F.array_sort("tokens"), "verdict", F.lit(i)).cast("decimal(20,0)").alias(f"h{i}") for i in (0, 1)]
    held = labelled.select(F.explode("tokens").alias("token"), (F.col("verdict") == "block").cast("int").alias("block"), *row)
    return held.groupBy("token").agg(F.count("*").alias("n"), F.sum("block").alias("n_block"), F.sum("h0").alias("f0"), F.sum("h1").alias("f1")).where(F.col("n") >= least).collect()  # bounded by mean tokens / min_support


def _information(n: int, n_block: int, rows: int, blocked: int) -> float:
    """Mutual information of holding a token and the verdict."""
    total = 0.0
    for joint, a, b in ((n_block, n, blocked), (n - n_block, n, rows - blocked), (blocked - n_block, rows - n, blocked), (rows - n - blocked + n_block, rows - n, rows - blocked)):
        if joint:
            total += joint / rows * math.log(joint * rows / (a * b))
    return total


def mine(labelled: DataFrame, min_support: float, min_confidence: float, least_rows: int = 5, most_items: int = 12) -> tuple[Items, DataFrame | None]:
    """(frequent tokens, pruned rules: antecedent, verdict, confidence, support, index token).

    ``labelled`` has ``tokens`` (array of distinct strings) and ``verdict``. Rules with an item beyond those mined are found by ``improved``.
    """
    rows, blocked = labelled.agg(F.count("*"), F.coalesce(F.sum((F.col("verdict") == "block").cast("int")), F.lit(0))).first()
    need = math.ceil(max(min_support * rows, least_rows))
    found = sorted(frequent_tokens(labelled, need), key=lambda r: r["token"]) if rows else []
    if not found:
        return Items({}, {}), None
    first: dict[tuple, str] = {}
    items = Items({r["token"]: r["n"] for r in found}, {r["token"]: first.setdefault((r["n"], r["n_block"], r["f0"], r["f1"]), r["token"]) for r in found}, need=need, rows=rows)
    own = [r for r in found if items.named[r["token"]] == r["token"]]
    pure = [([r["token"]], "block" if r["n_block"] else "allow", 1.0, r["n"] / rows) for r in own if r["n_block"] in (0, r["n"])]
    alone = F.array(*[F.struct(F.array(*map(F.lit, tokens)).alias("antecedent"), *[F.lit(x).alias(n) for n, x in zip(("verdict", "confidence", "support"), rest, strict=True)]) for tokens, *rest in pure])
    rules = labelled.sparkSession.range(1).select(F.inline(alone.cast(f"array<struct<{RULE}>>")))
    mixed = sorted((r for r in own if 0 < r["n_block"] < r["n"]), key=lambda r: (-_information(r["n"], r["n_block"], rows, blocked), r["token"]))
    if mixed:
        names = [r["token"] for r in mixed]
        most = _mined_items(labelled, names, most_items, need)
        by_count = lambda part: sorted(part, key=lambda t: (items.count[t], t))
        items.order, items.beyond = by_count(names[most:]) + by_count(names[:most]), len(names) - most
        if most:
            sets = labelled.select(F.concat(F.array_intersect(F.lit(names[:most]), F.col("tokens")), F.array(F.concat(F.lit("verdict:"), "verdict"))).alias("items"))
            rules = rules.unionByName(_mined_rules(sets, (need - 0.5) / rows, min_confidence))
    by_token = F.create_map(*[F.lit(x) for pair in items.count.items() for x in pair])
    rarest = F.array_min(F.transform("antecedent", lambda t: F.struct(by_token[t].alias("n"), t.alias("t"))))["t"]
    return items, rules.withColumn("index_token", rarest)


def _mined_items(labelled: DataFrame, names: list[str], most_items: int, need: int) -> int:
    """How many of the first ``names`` can be mined: fewer than ``need`` URLs hold over ``most_items`` of them, so every frequent itemset is in a URL with no more."""
    if len(names) <= most_items:
        return len(names)
    place = F.create_map(*[F.lit(x) for pair in zip(names, range(len(names)), strict=True) for x in pair])
    next_one = F.get(F.array_intersect(F.lit(names), F.col("tokens")), F.lit(most_items))
    ends = labelled.select(F.try_element_at(place, next_one).alias("end")).where("end is not null").groupBy("end").count().collect()  # one row an item at most
    held = 0
    for r in sorted(ends, key=lambda r: r["end"]):
        held += r["count"]
        if held >= need:
            return r["end"]
    return len(names)


def _mined_rules(sets: DataFrame, min_support: float, min_confidence: float) -> DataFrame:
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, min_support), minConfidence=min_confidence).fit(sets)
    rules = model.associationRules.where(F.col("consequent")[0].startswith("verdict:")).select(
        F.array_sort("antecedent").alias("antecedent"), F.substr(F.col("consequent")[0], F.lit(9)).alias("verdict"), "confidence", "support"
    )
    rules = rules.where(~F.exists("antecedent", lambda t: t.startswith("verdict:")))
    # a rule goes when dropping one of its tokens leaves a rule for the same verdict that is as confident
    shorter = rules.select(F.col("antecedent").alias("s_antecedent"), F.col("verdict").alias("s_verdict"), F.col("confidence").alias("s_confidence"))
    smaller = rules.select("antecedent", "verdict", "confidence", F.explode("antecedent").alias("without")).withColumn("left", F.array_remove("antecedent", F.col("without")))
    redundant = smaller.join(shorter, (F.col("left") == F.col("s_antecedent")) & (F.col("verdict") == F.col("s_verdict")) & (F.col("s_confidence") >= F.col("confidence"))).select("antecedent", "verdict").distinct()
    return rules.join(redundant, ["antecedent", "verdict"], "left_anti")


def mined_verdicts(combinations: DataFrame, items: Items, rules: DataFrame) -> DataFrame:
    """Best rule of each distinct combination of frequent tokens, by the inverted index."""
    named = F.create_map(*[F.lit(x) for pair in items.named.items() for x in pair])
    held = combinations.select("frequent", F.array_distinct(F.transform("frequent", lambda t: named[t])).alias("has"))
    hits = held.select("*", F.explode("has").alias("token")).join(rules, F.col("token") == F.col("index_token")).where(F.size(F.array_except("antecedent", "has")) == 0)
    best = F.max(F.struct("confidence", "support", F.col("verdict").alias("mined"), (-F.size("antecedent")).alias("n"), F.array_join("antecedent", " ").alias("because"))).alias("b")
    return hits.groupBy("frequent").agg(best).select("frequent", "b.mined", "b.because", "b.confidence", "b.support")


def improved(combinations: DataFrame, best: DataFrame, labelled: DataFrame, items: Items, min_confidence: float) -> DataFrame:
    """``best`` (as ``mined_verdicts`` gives it), bettered for each combination with an item that was not mined.

    A node is a combination with the places (in ``items.order``) of an antecedent within it that starts with such an item. It has a
    row for each set of later items that labelled URLs hold besides, with their numbers: its projected table. All nodes of
    a depth are counted together. Items that cannot lead to a better rule leave the table. With all that stay, the antecedent
    is a rule to try, and the other verdict's URLs left then are in every rule below: with those that the antecedent has of a verdict, they bound confidence.
    """
    named = {t: items.order.index(n) for t, n in items.named.items() if n in set(items.order)}
    place = F.create_map(*[F.lit(x) for pair in named.items() for x in pair])
    places = lambda tokens: F.array_sort(F.array_distinct(F.filter(F.transform(tokens, lambda t: F.try_element_at(place, t)), lambda i: i.isNotNull())))
    unmined = lambda c: F.filter(c, lambda i: i < items.beyond)
    rule = "struct<confidence:double,support:double,verdict:string>"

    def scored(verdict: str, n: Column, other: Column) -> Column:
        share = n / F.greatest(n + other, F.lit(1))
        return F.when((n >= items.need) & (share >= min_confidence), F.struct(share.alias("confidence"), (n / F.lit(items.rows)).alias("support"), F.lit(verdict).alias("verdict")).cast(rule))

    def better(x: Column) -> Column:
        return x.isNotNull() & (F.col("top").isNull() | (x > F.col("top")))

    def hopeful(block: Column, allow: Column, block_left: Column, allow_left: Column) -> Column:
        return better(scored("block", block, allow_left)) | better(scored("allow", allow, block_left))

    top = F.when(F.col("mined").isNotNull(), F.struct("confidence", "support", F.col("mined").alias("verdict")).cast(rule)).alias("top")
    tops = combinations.select("frequent", places(F.col("frequent")).alias("wanted")).where(F.get("wanted", F.lit(0)) < items.beyond).join(best, "frequent", "left")
    tops = durable(tops.select("frequent", "wanted", top, F.col("because")), "tops")
    held = labelled.select(places(F.col("tokens")).alias("held"), (F.col("verdict") == "block").cast("long").alias("b")).where(F.get("held", F.lit(0)) < items.beyond)
    held = held.groupBy("held").agg(F.sum("b").alias("block"), F.sum(1 - F.col("b")).alias("allow")).withColumn("salt", F.pmod(F.xxhash64("held"), F.lit(SALTS)).cast("int"))
    asked = tops.select("frequent", "wanted", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt")).select("*", F.explode(unmined(F.col("wanted"))).alias("first"))
    grown = asked.join(held.select("*", F.explode(unmined(F.col("held"))).alias("first")), ["first", "salt"])
    grown = grown.select("frequent", F.array("first").alias("antecedent"), F.filter(F.array_intersect("held", "wanted"), lambda i: i > F.col("first")).alias("later"), "block", "allow")
    node, sums, zero, none = ["frequent", "antecedent"], [F.sum(n).alias(n) for n in ("block", "allow")], F.lit(0), F.array().cast("array<int>")
    while True:
        grown = durable(grown.groupBy(*node, "later").agg(*sums), "grown")
        if grown.isEmpty():
            break
        whole = grown.groupBy(*node).agg(F.sum("block").alias("all_block"), F.sum("allow").alias("all_allow"))
        each = grown.select(*node, F.explode("later").alias("item"), "block", "allow").groupBy(*node, "item").agg(*sums).join(whole, node).join(tops, "frequent")
        changes = (F.col("block") < F.col("all_block")) | (F.col("allow") < F.col("all_allow"))
        useful = each.where(changes & hopeful(F.col("block"), F.col("allow"), zero, zero)).groupBy(*node).agg(F.array_sort(F.collect_list("item")).alias("useful"))
        grown = durable(grown.join(useful, node, "left").withColumn("useful", F.coalesce("useful", none)).withColumn("later", F.array_intersect("later", "useful")), "trimmed")
        full = lambda n: F.sum(F.when(F.size("later") == F.size("useful"), F.col(n)).otherwise(0)).alias(f"{n}_left")
        nodes = durable(grown.groupBy(*node, "useful").agg(*sums, full("block"), full("allow")), "nodes")
        counted = [F.col(n) for n in ("block", "allow", "block_left", "allow_left")]
        tried = [(scored("block", b, a), tokens) for b, a, tokens in ((*counted[:2], F.col("antecedent")), (*counted[2:], F.concat("antecedent", "useful")))]
        tried += [(scored("allow", a, b), tokens) for b, a, tokens in ((*counted[:2], F.col("antecedent")), (*counted[2:], F.concat("antecedent", "useful")))]
        rules = nodes.select("frequent", F.inline(F.array(*[F.struct(x.alias("rule"), (-F.size(tokens)).alias("n"), tokens.alias("tokens")) for x, tokens in tried]))).where("rule is not null")
        found = rules.groupBy("frequent").agg(F.max(F.struct("rule", "n", "tokens")).alias("found"))
        because = F.array_join(F.array_sort(F.transform("found.tokens", lambda i: F.element_at(F.lit(items.order), i + 1))), " ")
        wins = better(F.col("found.rule"))
        tops = durable(tops.join(found, "frequent", "left").select("frequent", "wanted", F.when(wins, F.col("found.rule")).otherwise(F.col("top")).alias("top"), F.when(wins, because).otherwise(F.col("because")).alias("because")), "tops")
        open_nodes = nodes.join(tops, "frequent").where(hopeful(*counted)).select(*node)
        grown = grown.join(open_nodes, node, "left_semi").select(*node, "later", "block", "allow", F.posexplode("later").alias("at", "item"))
        grown = grown.select("frequent", F.concat("antecedent", F.array("item")).alias("antecedent"), F.slice("later", F.col("at") + 2, F.size("later")).alias("later"), "block", "allow")
    searched = tops.where("top is not null").select("frequent", F.col("top.verdict").alias("mined"), "because", "top.confidence", "top.support")
    return best.join(tops, "frequent", "left_anti").unionByName(searched)


def judge(pages: DataFrame, rules=RULES, min_support: float = 0.01, min_confidence: float = 0.9, least_rows: int = 5, most_items: int = 12, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule, verdict, and for mined verdicts the tokens that decided."""
    url = F.col("url")
    host, path = host_and_path(url)
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url")).select("page_id", "url", host.alias("host"), path.alias("path"))
    rule, verdict = listed(F.col("host"), F.col("path"), rules)
    rows = rows.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("listed"), url_tokens(url, F.col("host"), F.col("path")).alias("tokens"))
    labelled = rows.where(F.col("listed").isNotNull()).select("tokens", F.col("listed").alias("verdict"))
    items, mined = mine(labelled, min_support, min_confidence, least_rows, most_items)
    if mined is None:
        decided = rows.withColumns({"mined": F.lit(None).cast("string"), "because": F.lit(None).cast("string")})
    else:
        rows = rows.withColumn("frequent", F.array_sort(F.array_intersect("tokens", F.lit(sorted(items.count)))))
        combinations = rows.where(F.col("listed").isNull()).select("frequent").distinct()
        found = mined_verdicts(combinations, items, mined)
        if items.beyond:
            found = improved(combinations, durable(found, "mined"), labelled, items, min_confidence)
        found = found.select(F.col("frequent").alias("m_frequent"), "mined", "because")
        found = found.withColumn("m_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        salted = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "path"), F.lit(SALTS)).cast("int"))
        decided = salted.join(found, F.col("listed").isNull() & (F.col("frequent") == F.col("m_frequent")) & (F.col("salt") == F.col("m_salt")), "left")
    return decided.select(
        "page_id", "host", "path", "rule", F.coalesce("listed", "mined", F.lit("allow")).alias("verdict"),
        F.when(F.col("listed").isNull(), F.col("because")).alias("mined_tokens"),
    )


def op4_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet"))
