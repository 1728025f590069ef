"""URL verdicts: host and path rules, and gradient-boosted trees on lexical features for the rest.

Everything is DataFrame operators. URLs that a rule decides are the labelled ones. Each URL becomes a few small
whole numbers (length, depth, digits, entropy, parameters, statistics of its host's suffix); trees are grown
level by level from sums of gradients by (node, feature, bin), which come from counts of distinct feature vectors
over all labelled URLs. Only those sums, at most nodes x features x bins rows, reach the driver. The fitted trees
are one SQL expression.

Edge cases: a null url, or one without ``://``, has an empty host and path; it gets the trees' verdict like any
other url no rule fits; without labelled URLs of both kinds the verdict is the label that there is, or allow;
repeated rows are judged alike; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edge_credit.llm.support import cut


@dataclass(frozen=True)
class UrlRule:
    host: str
    path: str
    verdict: str

    @property
    def name(self) -> str:
        return self.host + self.path


# The rules that label URLs.
RULES = (
    UrlRule("org", "/", "allow"),
    UrlRule("example.org", "/es/", "block"),
    UrlRule("example.org", "/en/1", "block"),
    UrlRule("com", "/fr/", "allow"),
    UrlRule("com", "/de/", "block"),
)
BINS = {"url_length": 16, "host_length": 16, "path_length": 16, "depth": 8, "digits": 12, "host_digits": 12, "host_entropy": 16, "path_entropy": 16, "parameters": 6, "host_labels": 8, "hyphens": 6, "suffix_rate": 11}


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (ASCII lower case) and path of a url by the contract's plain cuts."""
    after = F.when(F.instr(url, "://") > 0, F.substr(url, F.instr(url, "://") + 3))
    host = F.regexp_extract(F.coalesce(after, F.lit("")), r"^[^/?#]*", 0)
    path = F.regexp_extract(F.coalesce(after, F.lit("")), r"^[^/?#]*([^?#]*)", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), path


def rule_of(host: Column, path: Column, rules: tuple[UrlRule, ...]) -> tuple[Column, Column]:
    """Name and verdict of the longest rule that fits, or nulls. ``rules`` is a list the caller writes down."""
    if len(rules) > 4096:
        raise ValueError("give more rules than 4096 as a table and join it")
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: (len(r.name), r.name)):  # the longest is asked first
        fits = ((host == rule.host) | host.endswith("." + rule.host)) & path.startswith(rule.path)
        name, verdict = F.when(fits, F.lit(rule.name)).otherwise(name), F.when(fits, F.lit(rule.verdict)).otherwise(verdict)
    return name, verdict


def entropy(text: str) -> Column:
    """Bits a character, from the counts of the distinct characters."""
    kinds = F.array_distinct(F.filter(F.split(text, ""), lambda c: c != ""))
    counts = F.transform(kinds, lambda c: (F.length(text) - F.length(F.replace(F.col(text), c, F.lit("")))).cast("double"))
    total = F.aggregate(counts, F.lit(0.0), lambda acc, n: acc + n * F.log2(n))
    return F.when(F.length(text) > 0, F.log2(F.length(text)) - total / F.length(text)).otherwise(0.0)


def lexical(pages: DataFrame, rules: tuple[UrlRule, ...]) -> DataFrame:
    """``page_id, host, path, rule, ruled, suffix`` and the binned features that need the url alone."""
    host, path = split_url(F.col("url").cast("string"))
    cut_up = pages.select("page_id", F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), host.alias("host"), path.alias("path"))
    name, verdict = rule_of(F.col("host"), F.col("path"), rules)
    def digits(c: str) -> Column:
        return F.length(c) - F.length(F.translate(c, "0123456789", ""))

    raw = {
        "url_length": F.expr("length(url) div 8"), "host_length": F.expr("length(host) div 3"), "path_length": F.expr("length(path) div 3"),
        "depth": F.length("path") - F.length(F.replace("path", F.lit("/"), F.lit(""))), "digits": digits("url"), "host_digits": digits("host"),
        "host_entropy": F.floor(entropy("host") * 4), "path_entropy": F.floor(entropy("path") * 4),
        "parameters": F.when(F.instr("url", "?") > 0, 1 + F.length("url") - F.length(F.replace("url", F.lit("&"), F.lit("")))).otherwise(0),
        "host_labels": F.length("host") - F.length(F.replace("host", F.lit("."), F.lit(""))), "hyphens": F.length("host") - F.length(F.replace("host", F.lit("-"), F.lit(""))),
    }
    return cut_up.select("page_id", "host", "path", name.alias("rule"), verdict.alias("ruled"), F.substring_index("host", ".", -2).alias("suffix"), *[F.least(c.cast("int"), F.lit(BINS[k] - 1)).alias(k) for k, c in raw.items()])


def with_suffix_rate(rows: DataFrame) -> DataFrame:
    """Adds the share of blocked urls among the labelled ones of a host's last two labels, smoothed, in tenths."""
    rates = rows.where("ruled is not null").groupBy("suffix").agg(F.round((F.sum((F.col("ruled") == "block").cast("int")) + 5) / (F.count(F.lit(1)) + 10) * 10).cast("int").alias("suffix_rate"))
    salts = 32
    many = rates.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    dealt = rows.withColumn("salt", F.pmod(F.xxhash64("page_id"), F.lit(salts)).cast("int"))
    return dealt.join(many, ["suffix", "salt"], "left").drop("salt").withColumn("suffix_rate", F.coalesce("suffix_rate", F.lit(5)))


def tree_expression(splits: dict[int, tuple[str, int]], leaves: dict[int, float], node: int = 1) -> str:
    """A tree as nested conditions; node i has the children 2i and 2i + 1."""
    if node in splits:
        feature, at = splits[node]
        return f"if({feature} <= {at}, {tree_expression(splits, leaves, 2 * node)}, {tree_expression(splits, leaves, 2 * node + 1)})"
    return repr(leaves.get(node, 0.0))


def node_expression(splits: dict[int, tuple[str, int]], node: int = 1) -> str:
    if node in splits:
        feature, at = splits[node]
        return f"if({feature} <= {at}, {node_expression(splits, 2 * node)}, {node_expression(splits, 2 * node + 1)})"
    return str(node)


def fit_trees(labelled: DataFrame, trees: int = 8, depth: int = 3, rate: float = 0.5, ridge: float = 1.0) -> str:
    """A SQL expression of the log odds of ``block``. ``labelled``: binned features and ``ruled``."""
    features = list(BINS)
    counts = cut(labelled.groupBy(*features).agg(F.sum((F.col("ruled") == "block").cast("long")).alias("ones"), F.count(F.lit(1)).alias("n")))
    sums = counts.agg(F.sum("ones").alias("ones"), F.sum("n").alias("n")).first()
    if not sums.n or not 0 < sums.ones < sums.n:
        return "1D" if sums.n and sums.ones else "-1D"
    terms = [repr(math.log(sums.ones / (sums.n - sums.ones)))]
    for _ in range(trees):
        splits: dict[int, tuple[str, int]] = {}
        leaves: dict[int, float] = {}
        margin = " + ".join(terms)
        graded = counts.withColumn("p", F.expr(f"1 / (1 + exp(-({margin})))")).select(*features, (F.col("ones") - F.col("n") * F.col("p")).alias("g"), (F.col("n") * F.col("p") * (1 - F.col("p"))).alias("h"))
        for level in range(depth + 1):
            named = F.explode(F.array(*[F.struct(F.lit(f).alias("f"), F.col(f).alias("b")) for f in (features if level < depth else features[:1])]))
            rows = graded.select(F.expr(node_expression(splits)).alias("node"), "g", "h", named.alias("x")).groupBy("node", "x.f", "x.b").agg(F.sum("g").alias("g"), F.sum("h").alias("h")).collect()
            by: dict[int, dict[str, list]] = {}
            for r in rows:  # at most nodes x features x bins
                if 2**level <= r.node < 2 ** (level + 1):
                    by.setdefault(r.node, {}).setdefault(r.f, []).append((r.b, r.g, r.h))
            for node, found in sorted(by.items()):
                total_g, total_h = (math.fsum(x[i] for x in found[features[0]]) for i in (1, 2))
                leaves[node] = rate * total_g / (total_h + ridge)
                best = (1e-6, None)
                for f in features if level < depth else []:
                    g = h = 0.0
                    for b, gb, hb in sorted(found[f])[:-1]:
                        g, h = g + gb, h + hb
                        gain = g * g / (h + ridge) + (total_g - g) ** 2 / (total_h - h + ridge) - total_g**2 / (total_h + ridge)
                        if gain > best[0] + 1e-9:
                            best = (gain, (f, b))
                if best[1]:
                    splits[node] = best[1]
            if level < depth and not any(2**level <= n < 2 ** (level + 1) for n in splits):
                break
        if not splits:
            break
        terms.append(tree_expression(splits, leaves))
    return " + ".join(f"({t})" for t in terms)


def judge_urls(pages: DataFrame, rules: tuple[UrlRule, ...] = RULES) -> DataFrame:
    """``page_id, host, path, rule, verdict, block_odds`` (the trees' log odds of block) for every row."""
    rows = with_suffix_rate(lexical(pages, rules))
    margin = F.expr(fit_trees(rows.where("ruled is not null"))).cast("double")
    return rows.withColumn("block_odds", margin).select("page_id", "host", "path", "rule", F.coalesce("ruled", F.when(F.col("block_odds") > 0, "block").otherwise("allow")).alias("verdict"), "block_odds")
