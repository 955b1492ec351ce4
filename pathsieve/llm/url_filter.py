"""URL filters: an ordered rule list, and gradient-boosted trees on lexical features for the urls that no rule decides.

Everything is DataFrame and SQL expressions. The trees are grown level by level from histograms that one aggregation
per level returns; the model is a nest of CASE WHEN, so scoring stays inside generated code. Only split candidates
(at most nodes x features x bins rows) ever reach the driver. The rates of suffixes are tables in the shared folder,
joined by key: broadcast where their files are small enough for Spark, shuffled otherwise.

Defined results: a null url, or one without "://", has empty host and path and is scored on its characters (null: as
the empty text). Repeated rows get equal verdicts. With no labelled row at all, or labels of one kind only, the model
is that kind's constant (allow where there are none). Columns of the caller's table pass through under any names but
those that judge adds, which it replaces. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, materialise

#: Fixed values of the contract: verdict, host, path prefix.
RULES = [
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
]
MAX_RULES = 1000
#: Parts that labelled urls are dealt to for the rates that trees are grown on.
FOLDS = 4


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a url."""
    at = F.coalesce(F.instr(url, "://"), F.lit(0))
    rest = F.when(at > 0, F.substr(url, at + F.lit(3), F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    path = F.regexp_extract(F.substr(rest, F.length(host) + F.lit(1), F.length(rest) + F.lit(1)), r"^([^?#]*)", 1)
    return ascii_lower(host), path


def apply_rules(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest fitting rule, else nulls. A rule fits its host and all subdomains of it."""
    if len(rules) > MAX_RULES:
        raise ValueError(f"at most {MAX_RULES} rules")
    rule = verdict = None
    for kind, h, p in sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule = F.when(fits, F.lit(h + p)) if rule is None else rule.when(fits, F.lit(h + p))
        verdict = F.when(fits, F.lit(kind)) if verdict is None else verdict.when(fits, F.lit(kind))
    return (rule, verdict) if rule is not None else (F.lit(None).cast("string"), F.lit(None).cast("string"))


def _entropy(s: Column) -> Column:
    """Shannon entropy in bits of the characters of s."""
    n = F.length(s)
    # how often each distinct character stands in s: what is lost when it is taken out
    count = lambda ch: n - F.length(F.replace(s, ch, F.lit("")))
    each = F.transform(F.filter(F.array_distinct(F.split(s, "")), lambda ch: F.length(ch) > 0), lambda ch: count(ch) * F.log2(n / F.greatest(count(ch), F.lit(1))))
    return F.when(n > 0, F.aggregate(each, F.lit(0.0), lambda a, x: a + x) / n).otherwise(F.lit(0.0))


def lexical(url: Column, host: Column, path: Column) -> dict[str, Column]:
    """The features without suffix statistics. Entropy is that of the whole host and path."""
    u = F.coalesce(url, F.lit(""))
    query = F.regexp_extract(u, r"\?([^#]*)", 1)
    digits = F.length(F.regexp_replace(u, r"[^0-9]", ""))
    return {
        "length": F.length(u).cast("double"),
        "host_length": F.length(host).cast("double"),
        "path_length": F.length(path).cast("double"),
        "depth": F.size(F.filter(F.split(path, "/"), lambda x: x != "")).cast("double"),
        "labels": F.size(F.split(host, "\\.")).cast("double"),
        "digit_ratio": digits / F.greatest(F.length(u), F.lit(1)),
        "hyphens": F.length(F.regexp_replace(host, "[^-]", "")).cast("double"),
        "entropy": _entropy(F.concat(host, path)),
        "params": F.when(query == "", F.lit(0.0)).otherwise(F.size(F.split(query, "&")).cast("double")),
        "fragment": F.when(F.contains(u, F.lit("#")), F.lit(1.0)).otherwise(F.lit(0.0)),
    }


def suffixes(host: Column, path: Column) -> dict[str, Column]:
    """What suffix statistics are kept of: last host label, last two, file extension, first path segment."""
    return {
        "tld": F.substring_index(host, ".", -1),
        "domain": F.substring_index(host, ".", -2),
        "extension": F.regexp_extract(path, r"\.([A-Za-z0-9]+)$", 1),
        "section": F.regexp_extract(path, r"^/([^/]+)/", 1),
    }


@dataclass
class UrlModel:
    """Boosted trees: prior log-odds, per kind of suffix a table (key, rate, rates), each key once, and per tree a nest of
    (feature, threshold, low, high). rates[f] is the rate without the labelled rows of fold f."""

    prior: float
    rates: dict[str, DataFrame]
    trees: list = field(default_factory=list)
    base_rate: float = 0.5

    def add_features(self, df: DataFrame, url: Column, host: Column, path: Column, names: list[str] | None = None, fold: Column | None = None) -> DataFrame:
        """df with the features (the named ones) as columns _u_f_*. A suffix without labelled rows has the overall rate.
        With a fold, rates are those of the other folds' rows."""
        plain = lexical(url, host, path)
        df = df.withColumns({f"_u_f_{k}": c for k, c in plain.items() if names is None or k in names})
        for kind, key in suffixes(host, path).items():
            if names is None or f"rate_{kind}" in names:
                rate = F.lit(self.base_rate)
                if kind in self.rates:
                    rate_of = F.col("rate") if fold is None else F.col("rates")
                    df = df.withColumn("_u_key", key).join(self.rates[kind].select(F.col("key").alias("_u_key"), rate_of.alias("_u_rate")), "_u_key", "left")
                    if fold is not None:
                        df = df.withColumn("_u_rate", F.get("_u_rate", fold))
                    rate = F.coalesce("_u_rate", rate)
                df = df.withColumn(f"_u_f_rate_{kind}", rate).drop("_u_key", "_u_rate")
        return df

    def used(self) -> list[str]:
        """The features that the trees look at."""
        def names(node):
            return {node[0]} | names(node[2]) | names(node[3]) if isinstance(node, tuple) else set()

        return sorted(set().union(*map(names, self.trees)))

    def log_odds(self, features: dict[str, Column]) -> Column:
        def walk(node) -> Column:
            if not isinstance(node, tuple):
                return F.lit(float(node))
            name, cut, low, high = node
            return F.when(features[name] < F.lit(float(cut)), walk(low)).otherwise(walk(high))

        total = F.lit(float(self.prior))
        for tree in self.trees:
            total = total + walk(tree)
        return total


def fit(
    labelled: DataFrame, url: str = "url", label: str = "label", trees: int = 6, depth: int = 3, bins: int = 16,
    rate: float = 0.5, sample_rows: int = 200_000, l2: float = 1.0, least_rows: int = 10,
) -> UrlModel:
    """Fit on rows (url, label 0/1). Suffix statistics count all labelled rows and keep every suffix. The trees see at
    most about sample_rows rows, taken by hash, each with the rates that the rows of other folds (urls dealt by hash)
    give, so no row's own label is among its features."""
    host, path = split_url(F.col(url))
    base = labelled.where(F.col(label).isNotNull()).select(F.col(url).alias("_u_url"), F.col(label).cast("double").alias("_u_y"), host.alias("_u_host"), path.alias("_u_path"))
    n, positive = base.agg(F.count("*"), F.coalesce(F.sum("_u_y"), F.lit(0.0))).first()
    if not n or positive in (0.0, float(n)):
        return UrlModel(prior=6.0 if n and positive else -6.0, rates={})
    overall = positive / n
    model = UrlModel(prior=math.log(overall / (1 - overall)), rates={}, base_rate=overall)
    for kind, key in suffixes(F.col("_u_host"), F.col("_u_path")).items():
        each = [F.count("*").alias("n"), F.sum("_u_y").alias("p")]
        for f in range(FOLDS):
            each += [F.count_if(_fold(F.col("_u_url")) == f).alias(f"n{f}"), F.sum(F.when(_fold(F.col("_u_url")) == f, F.col("_u_y")).otherwise(0.0)).alias(f"p{f}")]
        rate_of = lambda p, n: (p + F.lit(10 * overall)) / (n + 10)
        without = F.array(*[rate_of(F.col("p") - F.col(f"p{f}"), F.col("n") - F.col(f"n{f}")) for f in range(FOLDS)])
        model.rates[kind] = materialise(base.groupBy(key.alias("key")).agg(*each).select("key", rate_of(F.col("p"), F.col("n")).alias("rate"), without.alias("rates")), f"url-{kind}")
    keep = F.lit(True) if n <= sample_rows else F.pmod(F.xxhash64("_u_url"), F.lit(1_000_000)) < int(1_000_000 * sample_rows / n)
    wide = model.add_features(base.where(keep), F.col("_u_url"), F.col("_u_host"), F.col("_u_path"), fold=_fold(F.col("_u_url")))
    names = [c.removeprefix("_u_f_") for c in wide.columns if c.startswith("_u_f_")]
    rows = wide.select("_u_y", *[F.col(f"_u_f_{k}").alias(k) for k in names])
    quantiles = rows.agg(*[F.percentile_approx(k, [i / bins for i in range(1, bins)], 10_000).alias(k) for k in names]).first()
    cuts = {k: sorted(set(quantiles[k] or [])) for k in names}
    cuts = {k: v for k, v in cuts.items() if v}
    # rows that agree in all bins are one row with a weight: the histograms read this small table only
    bin_of = {k: sum((F.when(F.col(k) >= float(c), 1).otherwise(0) for c in v), F.lit(0)) for k, v in cuts.items()}
    packed = rows.select("_u_y", *[b.alias(k) for k, b in bin_of.items()]).groupBy(*cuts).agg(F.count("*").alias("_u_n"), F.sum("_u_y").alias("_u_p"))
    packed = packed.withColumn("_u_m", F.lit(float(model.prior))).persist()
    for _ in range(trees):
        tree = _grow(packed, cuts, depth, rate, l2, least_rows)
        if tree is None:
            break
        model.trees.append(tree)
        # the margin is carried as a column, so that plans stay as small as the first one
        after = packed.withColumn("_u_m", F.col("_u_m") + _on_bins(tree, cuts)).persist()
        after.count()
        packed.unpersist()
        packed = after
    packed.unpersist()
    return model


def _fold(url: Column) -> Column:
    return F.pmod(F.xxhash64(F.lit("fold"), url), F.lit(FOLDS)).cast("int")


def _on_bins(tree, cuts) -> Column:
    """A tree as an expression over bin numbers: value < cuts[b] is bin <= b."""
    if not isinstance(tree, tuple):
        return F.lit(float(tree))
    name, cut, low, high = tree
    return F.when(F.col(name) <= cuts[name].index(cut), _on_bins(low, cuts)).otherwise(_on_bins(high, cuts))


def _grow(packed: DataFrame, cuts: dict, depth: int, rate: float, l2: float, least_rows: int):
    p = F.lit(1.0) / (F.lit(1.0) + F.exp(-F.col("_u_m")))
    work = packed.withColumn("_u_g", F.col("_u_p") - F.col("_u_n") * p).withColumn("_u_h", F.col("_u_n") * p * (1 - p)).withColumn("_u_node", F.lit(0))
    splits: dict[int, tuple[str, int]] = {}
    value: dict[int, float] = {}
    for level in range(depth):
        stack = ", ".join(f"'{k}', `{k}`" for k in cuts)
        hist = (
            work.where(F.col("_u_node") >= 0).selectExpr("_u_node", "_u_g", "_u_h", "_u_n", f"stack({len(cuts)}, {stack}) as (f, b)")
            .groupBy("_u_node", "f", "b").agg(F.sum("_u_g").alias("g"), F.sum("_u_h").alias("h"), F.sum("_u_n").alias("n")).collect()
        )
        by: dict[tuple[int, str], dict[int, tuple]] = {}
        for r in hist:
            by.setdefault((r["_u_node"], r["f"]), {})[r["b"]] = (r["g"], r["h"], r["n"])
        best: dict[int, tuple] = {}
        for (node, f), bins in sorted(by.items()):
            G, H, N = (sum(x[i] for x in bins.values()) for i in range(3))
            value[node] = rate * G / (H + l2)
            g = h = n = 0.0
            for b in range(len(cuts[f])):
                x = bins.get(b, (0.0, 0.0, 0))
                g, h, n = g + x[0], h + x[1], n + x[2]
                if n < least_rows or N - n < least_rows:
                    continue
                gain = g * g / (h + l2) + (G - g) ** 2 / (H - h + l2) - G * G / (H + l2)
                if gain > 1e-6 and gain > best.get(node, (1e-6,))[0] + 1e-12:
                    best[node] = (gain, f, b, rate * g / (h + l2), rate * (G - g) / (H - h + l2))
        if not best:
            break
        step = F.lit(-1)
        for node, (_, f, b, low, high) in best.items():
            splits[node] = (f, b)
            value[2 * node + 1], value[2 * node + 2] = low, high
            step = F.when(F.col("_u_node") == node, F.when(F.col(f) <= b, 2 * node + 1).otherwise(2 * node + 2)).otherwise(step)
        if level + 1 < depth:
            work = work.withColumn("_u_node", step)

    def build(node: int):
        if node not in splits:
            return value.get(node, 0.0)
        f, b = splits[node]
        return (f, cuts[f][b], build(2 * node + 1), build(2 * node + 2))

    return build(0) if splits else None


def judge(pages: DataFrame, model: UrlModel, url: str = "url", rules=RULES, block_at: float = 0.5) -> DataFrame:
    """Adds host, path, rule, score (the model's probability of block) and verdict, replacing columns so named."""
    added = ("host", "path", "rule", "score", "verdict")
    kept = [c for c in pages.columns if c.lower() not in added]
    host, path = split_url(F.col("_u_url"))
    # the caller's columns travel as one, so no name of theirs can clash
    out = pages.select(F.struct(*[F.col(f"`{c}`") for c in kept]).alias("_u_row"), F.col(url).alias("_u_url")).withColumns({"_u_host": host, "_u_path": path})
    used = model.used()
    out = model.add_features(out, F.col("_u_url"), F.col("_u_host"), F.col("_u_path"), used)  # each once, before the trees ask for them
    rule, verdict = apply_rules(F.col("_u_host"), F.col("_u_path"), rules)
    odds = model.log_odds({k: F.col(f"_u_f_{k}") for k in used})
    out = out.withColumns({"_u_score": F.lit(1.0) / (F.lit(1.0) + F.exp(-odds)), "_u_rule": rule, "_u_ruled": verdict})
    by_model = F.when(F.col("_u_score") >= block_at, F.lit("block")).otherwise(F.lit("allow"))
    return out.select("_u_row.*", F.col("_u_host").alias("host"), F.col("_u_path").alias("path"), F.col("_u_rule").alias("rule"), F.col("_u_score").alias("score"), F.coalesce("_u_ruled", by_model).alias("verdict"))


def labelled_by_rules(pages: DataFrame, url: str = "url", rules=RULES) -> DataFrame:
    """Labelled urls: those that the rule list decides (block 1, allow 0)."""
    host, path = split_url(F.col(url))
    verdict = apply_rules(host, path, rules)[1]
    return pages.select(F.col(url).alias("url"), F.when(verdict == "block", 1).when(verdict == "allow", 0).alias("label")).where("label is not null")
