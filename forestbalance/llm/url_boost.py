"""URL filter: longest matching rule, else gradient-boosted trees on lexical features, in DataFrame operations only.

The trees are learned from the URLs that rules judge. Every level of a tree is one aggregation of gradient histograms; the
learned model is a Column expression, so scoring is a projection inside generated code.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise

# The rules of the contract, in its order.
RULES = (
    ("block", "com/en/"),
    ("allow", "example.com/en/7"),
    ("allow", "net/de/"),
    ("block", "example.net/de/8"),
    ("block", "org/es/"),
)

FEATURES = ("url_length", "host_length", "labels", "hyphens", "depth", "digit_ratio", "entropy", "parameters", "suffix_rate")


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null or without ``://``."""
    after = F.when(F.instr(url, "://") > 0, F.regexp_extract(url, r"(?s)^.*?://(.*)$", 1)).otherwise("")
    host = F.translate(F.regexp_extract(after, r"(?s)^([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(after, r"(?s)^[^/?#]*([^?#]*)", 1)
    return host, path


def rule_verdict(host: Column, path: Column, rules=RULES) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, both null if none does."""
    choice = F.lit(None)
    kind = "struct<rule:string,verdict:string>"
    for verdict, rule in sorted(rules, key=lambda r: len(r[1])):
        name, slash, start = rule.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith(slash + start)
        choice = F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(choice.cast(kind))
    return choice


def lexical(url: Column, host: Column, path: Column) -> list[Column]:
    """All features but the suffix statistic; null URLs count as empty."""
    url = F.coalesce(url, F.lit(""))
    size = F.length(url)
    chars = F.split(url, "")
    share = lambda c: (size - F.length(F.replace(url, c, F.lit("")))).cast("double") / size
    entropy = F.aggregate(F.array_distinct(chars), F.lit(0.0), lambda s, c: s - F.when(c == "", 0.0).otherwise(share(c) * F.log2(share(c))))
    digits = size - F.length(F.regexp_replace(url, "[0-9]", ""))
    return [
        size.cast("double").alias("url_length"),
        F.length(host).cast("double").alias("host_length"),
        F.size(F.split(host, r"\.")).cast("double").alias("labels"),
        (F.length(url) - F.length(F.replace(url, F.lit("-"), F.lit("")))).cast("double").alias("hyphens"),
        (F.length(path) - F.length(F.replace(path, F.lit("/"), F.lit("")))).cast("double").alias("depth"),
        F.when(size > 0, digits.cast("double") / size).otherwise(0.0).alias("digit_ratio"),
        F.when(size > 0, entropy).otherwise(0.0).alias("entropy"),
        F.when(F.instr(url, "?") > 0, 1 + size - F.length(F.replace(url, F.lit("&"), F.lit("")))).otherwise(0).cast("double").alias("parameters"),
    ]


def suffix(host: Column) -> Column:
    return F.element_at(F.split(host, r"\."), -1)


@dataclass
class Boosted:
    """Trees as nested tuples (feature, cut, below, above) with leaf values; ``base``: the log-odds to begin with."""

    base: float
    trees: list = field(default_factory=list)

    def margin(self, column=F.col, cut=lambda f, c: c) -> Column:
        """Log-odds as an expression; ``column`` and ``cut`` say how a feature and its cut are read."""

        def walk(t) -> Column:
            return F.lit(float(t)) if not isinstance(t, tuple) else F.when(column(t[0]) <= F.lit(cut(t[0], t[1])), walk(t[2])).otherwise(walk(t[3]))

        total = F.lit(self.base)
        for t in self.trees:
            total = total + walk(t)
        return total

    def value(self, row: dict) -> float:
        total = self.base
        for t in self.trees:
            while isinstance(t, tuple):
                t = t[2] if row[t[0]] <= t[1] else t[3]
            total += t
        return total


def _counter(feature: str):
    return lambda s, c: s + (F.col(feature) > c).cast("int")


def _put(tree, path: str, new):
    if not path:
        return new
    f, c, b, a = tree
    return (f, c, _put(b, path[1:], new), a) if path[0] == "b" else (f, c, b, _put(a, path[1:], new))


def boost(rows: DataFrame, features=FEATURES, trees: int = 8, depth: int = 2, bins: int = 16, rate: float = 0.4, smooth: float = 1.0) -> Boosted:
    """Fit on ``rows`` (features, ``bad`` 0 or 1, ``n`` equal rows), both classes weighing the same in sum.

    Each level of a tree asks for one histogram of leaves x features x bins.
    """
    start = rows.agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("bad")).alias("bad"), *(F.percentile_approx(f, [i / bins for i in range(1, bins)], 1000).alias(f) for f in features)).first()
    if not start["n"]:
        return Boosted(math.log(0.01))
    if start["bad"] in (0, start["n"]):
        return Boosted(math.log(99.0) if start["bad"] else -math.log(99.0))
    model = Boosted(0.0)
    weight = F.when(F.col("bad") == 1, F.lit(start["n"] / (2.0 * start["bad"]))).otherwise(F.lit(start["n"] / (2.0 * (start["n"] - start["bad"]))))
    cuts = {f: sorted(set(start[f])) for f in features}
    binned = F.array(*(F.aggregate(F.array(*(F.lit(c) for c in cuts[f])), F.lit(0), _counter(f)) for f in features))
    rows = materialise(rows.select(binned.alias("bin"), "bad", (F.col("n") * weight).alias("n")).groupBy("bin").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("bad")).alias("bad")), "bins")
    place = {f: k for k, f in enumerate(features)}
    column = lambda f: F.col("bin")[place[f]]
    # A value is at most a cut if its bin is at most the cut's number.
    number = lambda f, c: cuts[f].index(c)
    for _ in range(trees):
        tree, sums, fixed = 0.0, {"": None}, set()
        chance = 1 / (1 + F.exp(-model.margin(column, number)))
        graded = rows.select("bin", (F.col("bad") - F.col("n") * chance).alias("g"), (F.col("n") * chance * (1 - chance)).alias("h"))
        for _level in range(depth):
            leaf = Boosted(0.0, [_numbered(tree, sorted(sums))]).margin(column, number)
            table = graded.select(leaf.cast("int").alias("leaf"), "g", "h", F.posexplode("bin").alias("f", "b")).groupBy("leaf", "f", "b").agg(F.sum("g").alias("g"), F.sum("h").alias("h")).collect()
            for k, path in enumerate(sorted(sums)):
                if path in fixed:
                    continue
                own = [r for r in table if r["leaf"] == k]
                g, h = (sum(r[c] for r in own if r["f"] == 0) for c in ("g", "h"))
                sums[path] = (g, h)
                best = None
                for i, f in enumerate(features):
                    per, gb, hb = {r["b"]: r for r in own if r["f"] == i}, 0.0, 0.0
                    for b, cut in enumerate(cuts[f]):
                        if b in per:
                            gb, hb = gb + per[b]["g"], hb + per[b]["h"]
                        gain = gb**2 / (hb + smooth) + (g - gb) ** 2 / (h - hb + smooth) - g**2 / (h + smooth)
                        if gain > 1e-6 and (best is None or gain > best[0] + 1e-9):
                            best = (gain, f, cut, (gb, hb), (g - gb, h - hb))
                if best is None:
                    fixed.add(path)
                    continue
                tree = _put(tree, path, (best[1], best[2], 0.0, 0.0))
                del sums[path]
                sums |= {path + "b": best[3], path + "a": best[4]}
        for path, (g, h) in sums.items():
            tree = _put(tree, path, rate * g / (h + smooth))
        model.trees.append(tree)
    return model


def _numbered(tree, paths: list[str]):
    """The tree with the number of each leaf as its value."""
    for k, path in enumerate(paths):
        tree = _put(tree, path, float(k))
    return tree


#: Folds of the ruled pages: a page is learned from with the suffix statistics of the other folds.
FOLDS = 5


def suffix_statistics(ruled: DataFrame) -> DataFrame:
    """(suffix, n, bad, n0, bad0, n1, ...): ruled pages and blocked ones of each host suffix, in all and in each fold."""
    one = lambda k, c: F.sum(F.when(F.col("fold") == k, c).otherwise(0))
    each = [x for k in range(FOLDS) for x in (one(k, F.lit(1)).alias(f"n{k}"), one(k, F.col("bad")).alias(f"bad{k}"))]
    return ruled.groupBy(suffix(F.col("host")).alias("suffix")).agg(F.count(F.lit(1)).alias("n"), F.sum("bad").alias("bad"), *each)


def _featured(df: DataFrame, counts: DataFrame, held_back: Column | None, *keep: str) -> DataFrame:
    """The features of rows (url, host, path); ``held_back``: a fold whose pages do not count in the suffix rate."""
    n, bad = F.col("n"), F.col("bad_in")
    if held_back is not None:
        n = n - F.array(*(F.col(f"n{k}") for k in range(FOLDS)))[held_back]
        bad = bad - F.array(*(F.col(f"bad{k}") for k in range(FOLDS)))[held_back]
    rate = F.coalesce((bad + 1) / (n + 2), F.lit(0.5)).alias("suffix_rate")
    # No hint: the statistics are broadcast where their measured size allows, else the skew of common suffixes is split.
    joined = df.withColumn("suffix", suffix(F.col("host"))).join(counts.withColumnRenamed("bad", "bad_in"), "suffix", "left")
    return joined.select(*keep, *lexical(F.col("url"), F.col("host"), F.col("path")), rate)


def ruled_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES) -> DataFrame:
    """(page_id, url, host, path, fit, bad, fold, unit): the rule that fits, if any, and a fold and a number in [0, 1) by hash."""
    url = F.col("url")
    host, path = url_parts(url)
    named = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url")).withColumns({"host": host, "path": path})
    fit = named.withColumn("fit", rule_verdict(F.col("host"), F.col("path"), rules)).withColumn("bad", (F.col("fit.verdict") == "block").cast("int"))
    h = F.xxhash64("page_id", "url")
    return fit.withColumns({"fold": F.pmod(h, F.lit(FOLDS)).cast("int"), "unit": F.shiftrightunsigned(F.xxhash64("url", "page_id"), 11) / F.lit(float(1 << 53))})


def learn_urls(ruled: DataFrame, train_rows: int = 20_000, **boosting) -> tuple[Boosted, DataFrame]:
    """The model, and the suffix statistics it reads; ``ruled`` holds pages that rules judge."""
    counts = materialise(suffix_statistics(ruled), "suffixes")
    total = counts.agg(F.sum("n")).first()[0] or 0
    sample = ruled.filter(F.col("unit") < F.lit(train_rows / total if total else 0.0)).select("page_id", "url", "host", "path", "bad", "fold").distinct()
    rows = materialise(_featured(sample, counts, F.col("fold"), "bad").groupBy(*FEATURES, "bad").agg(F.count(F.lit(1)).alias("n")), "urlrows")
    return boost(rows, **boosting), counts


def with_margin(rows: DataFrame, model: Boosted, counts: DataFrame) -> DataFrame:
    """Rows of ``ruled_pages`` with ``margin``, the log-odds of block."""
    keep = ("page_id", "host", "path", "fit")
    return _featured(rows, counts, None, *keep).withColumn("margin", model.margin())


def judge_urls(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES, train_rows: int = 20_000, **boosting) -> DataFrame:
    """One row per page: id, host, path, rule, verdict (allow or block) and ``margin``, the model's log-odds of block.

    A fitting rule decides; else the model, which blocks above even odds (an exact tie is allowed). It is fitted on the share
    of the ruled pages, by a hash of id and URL, at which ``train_rows`` are expected (all, if there are fewer; rows that
    repeat both count once); suffix statistics count all ruled pages. If rules judge none, the model allows. Null URLs and
    URLs without ``://`` have empty host and path and are judged by the model. Repeated rows and null ids are judged each;
    an empty table gives no rows. Only id and URL are read, whole.
    """
    ruled = ruled_pages(pages, id_col, url_col, rules)
    model, counts = learn_urls(ruled.filter("fit is not null"), train_rows, **boosting)
    return with_margin(ruled, model, counts).select(
        F.col("page_id").alias(id_col),
        "host",
        "path",
        F.col("fit.rule").alias("rule"),
        F.coalesce(F.col("fit.verdict"), F.when(F.col("margin") > 0, "block").otherwise("allow")).alias("verdict"),
        "margin",
    )


def held_out_accuracy(pages: DataFrame, rules=RULES, train_rows: int = 20_000, **boosting) -> DataFrame:
    """(bad, n, right): of the last fold's ruled pages, how many the model judges like the rules, learned from the others."""
    ruled = ruled_pages(pages, rules=rules).filter("fit is not null")
    model, counts = learn_urls(ruled.filter(F.col("fold") < FOLDS - 1), train_rows, **boosting)
    tested = with_margin(ruled.filter(F.col("fold") == FOLDS - 1), model, counts)
    bad = F.col("fit.verdict") == "block"
    return tested.groupBy(bad.cast("int").alias("bad")).agg(F.count(F.lit(1)).alias("n"), F.sum((bad == (F.col("margin") > 0)).cast("int")).alias("right"))
