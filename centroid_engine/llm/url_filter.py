"""URL filters: host and path rules, and boosted trees on lexical features for all other URLs.

Main path: DataFrame functions only. Trees are grown over histograms that Spark aggregates (bins are the
features' quantiles on a bounded labelled sample) and applied as one nested CASE expression per tree.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut

#: Labelled URLs that the trees are fitted on, at most: the ones with the smallest hashes.
FIT_ROWS = 50_000
ROUNDS, DEPTH, BINS, RATE, RIDGE, MIN_LEAF = 12, 3, 16, 0.3, 1.0, 20
BLOCK_SCORE = 0.5
ADDRESS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


@dataclass(frozen=True)
class Rule:
    host: str
    path: str
    verdict: str

    @property
    def name(self) -> str:
        return self.host + self.path


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null or without ``://``."""
    u = F.coalesce(url, F.lit(""))
    return ascii_lower(F.regexp_extract(u, ADDRESS, 1)), F.regexp_extract(u, ADDRESS, 2)


def matched_rule(host: Column, path: Column, rules: list[Rule]) -> Column:
    """The longest rule that fits the host or a domain above it, and the start of the path; else null."""
    out = F.lit(None).cast("struct<name:string,verdict:string>")
    for r in sorted(rules, key=lambda r: (len(r.name), r.name)):
        fits = ((host == r.host) | host.endswith("." + r.host)) & path.startswith(r.path)
        out = F.when(fits, F.struct(F.lit(r.name).alias("name"), F.lit(r.verdict).alias("verdict"))).otherwise(out)
    return out


def host_suffix(host: Column) -> Column:
    """The last two labels of a host."""
    return F.substring_index(host, ".", -2)


def features(url: Column, host: Column, path: Column) -> dict[str, Column]:
    """Lexical features of a URL, all doubles; entropy is of the host's letters."""
    u = F.coalesce(url, F.lit(""))
    chars = F.filter(F.split(host, ""), lambda c: c != "")
    shares = F.transform(F.array_distinct(chars), lambda c: F.size(F.filter(chars, lambda x: x == c)) / F.size(chars))
    entropy = F.aggregate(shares, F.lit(0.0), lambda a, p: a - p * F.log2(p))
    query = F.regexp_extract(u, r"\?([^#]*)", 1)
    got = {
        "length": F.length(u),
        "host_length": F.length(host),
        "path_length": F.length(path),
        "depth": F.regexp_count(path, F.lit("/[^/]")),
        "labels": F.regexp_count(host, F.lit(r"[^.]+")),
        "digit_ratio": F.regexp_count(u, F.lit("[0-9]")) / F.greatest(F.length(u), F.lit(1)),
        "hyphens": F.regexp_count(host, F.lit("-")),
        "parameters": F.regexp_count(query, F.lit("[^&]+")),
        "first_label": F.length(F.substring_index(host, ".", 1)),
        "vowels": F.regexp_count(host, F.lit("[aeiou]")) / F.greatest(F.length(host), F.lit(1)),
        "secure": F.when(u.startswith("https:"), 1).otherwise(0),
        "entropy": entropy,
    }
    return {k: F.coalesce(v.cast("double"), F.lit(0.0)) for k, v in got.items()}


@dataclass
class Boosted:
    """Trees as nested tuples (feature, threshold, left, right) or a leaf value; ``suffixes``: smoothed block rates."""

    names: list[str]
    base: float
    trees: list = field(default_factory=list)
    suffixes: dict = field(default_factory=dict)
    suffix_base: float = 0.0

    def with_suffix_rate(self, df: DataFrame) -> DataFrame:
        """Adds ``suffix_rate`` for the column host. The table joined has at most a row for each fitted URL (FIT_ROWS), so it is broadcast."""
        table = df.sparkSession.createDataFrame(sorted(self.suffixes.items()), "__sfx string, __rate double")
        out = df.withColumn("__s", host_suffix(F.col("host"))).join(F.broadcast(table), F.col("__s") == F.col("__sfx"), "left")
        return out.withColumn("suffix_rate", F.coalesce("__rate", F.lit(self.suffix_base))).drop("__s", "__sfx", "__rate")

    def margin(self, values: dict[str, Column]) -> Column:
        def walk(node) -> Column:
            return F.lit(float(node)) if isinstance(node, float) else F.when(values[node[0]] <= node[1], walk(node[2])).otherwise(walk(node[3]))

        total = F.lit(self.base)
        for t in self.trees:
            total = total + walk(t)
        return total

    def score(self, values: dict[str, Column]) -> Column:
        return 1 / (1 + F.exp(-self.margin(values)))


def fit(labelled: DataFrame, url: str = "url", label: str = "blocked", rounds: int = ROUNDS, depth: int = DEPTH, fit_rows: int = FIT_ROWS) -> Boosted:
    """Grow the trees on at most ``fit_rows`` labelled rows (those with the smallest hash of the url).

    With no labelled rows, or one class, the model is a constant. Rows without a label are left out. Each level
    of a tree is one aggregation to (node, feature, bin) sums, of a size that does not depend on the rows.
    """
    import math

    rows = labelled.where(F.col(label).isNotNull()).select(F.col(url).alias("url"), F.col(label).cast("double").alias("y"))
    rows = rows.withColumn("__o", F.xxhash64("url")).orderBy("__o", "url", "y").limit(fit_rows)
    host, path = split_url(F.col("url"))
    rows = cut(rows.withColumn("host", host).withColumn("path", path).select("y", "host", *[v.alias(k) for k, v in features(F.col("url"), F.col("host"), F.col("path")).items()]))
    n, s = rows.agg(F.count("y"), F.sum("y")).first()
    if not n or s in (0, n):
        return Boosted([], -20.0 if not n or not s else 20.0)
    rate = s / n
    model = Boosted([], math.log(rate / (1 - rate)), suffix_base=rate)
    top = rows.groupBy(host_suffix(F.col("host")).alias("sfx")).agg(F.count("y").alias("n"), F.sum("y").alias("s"))
    model.suffixes = {r["sfx"]: (r["s"] + 10 * rate) / (r["n"] + 10) for r in top.collect() if r["sfx"]}
    model.names = [c for c in rows.columns if c not in ("y", "host")] + ["suffix_rate"]
    rows = cut(model.with_suffix_rate(rows).drop("host"))
    probs = [i / BINS for i in range(1, BINS)]
    cuts = {c: sorted(set(q)) for c, q in zip(model.names, rows.select(*[F.percentile_approx(c, probs, 1000) for c in model.names]).first(), strict=True)}
    values = {c: F.col(c) for c in model.names}
    for _ in range(rounds):
        p = model.score(values)
        work = rows.select(*model.names, (F.col("y") - p).alias("g"), (p * (1 - p)).alias("h"))
        model.trees.append(_tree(work, model.names, cuts, depth))
    return model


def _tree(work: DataFrame, names: list[str], cuts: dict, depth: int):
    """One regression tree on gradients g and curvatures h, level by level; children of node i are 2i and 2i + 1."""
    splits: dict[int, tuple] = {}
    leaf: dict[int, float] = {}
    bins = F.array(*[F.struct(F.lit(i).alias("f"), sum((F.when(F.col(c) > t, 1).otherwise(0) for t in cuts[c]), F.lit(0)).alias("b")) for i, c in enumerate(names)])
    work = work.withColumn("node", F.lit(1))
    level_nodes = [1]
    for level in range(depth + 1):
        table = work.select("node", "g", "h", F.explode(bins).alias("fb")).groupBy("node", "fb.f", "fb.b").agg(
            F.sum("g").alias("g"), F.sum("h").alias("h"), F.count(F.lit(1)).alias("n"))
        sums: dict = {}
        for r in table.collect():  # nodes x features x bins
            # rounded, so that the order in which doubles were added does not choose a split
            sums.setdefault(r["node"], {}).setdefault(r["f"], {})[r["b"]] = (round(r["g"], 9), round(r["h"], 9), r["n"])
        grown = []
        for node in level_nodes:
            found = _best_split(sums.get(node, {}), names, cuts) if level < depth else None
            if found:
                splits[node] = found
                grown.append(node)
            else:
                first = next(iter(sums.get(node, {}).values()), {})
                G, H = (sum(v[i] for v in first.values()) for i in range(2))
                leaf[node] = RATE * G / (H + RIDGE)
        if not grown:
            break
        move = F.col("node")
        for node in grown:
            c, t = splits[node]
            move = F.when(F.col("node") == node, F.when(F.col(c) <= t, 2 * node).otherwise(2 * node + 1)).otherwise(move)
        work = work.withColumn("node", move)
        level_nodes = [x for node in grown for x in (2 * node, 2 * node + 1)]
        work = work.where(F.col("node").isin(level_nodes))

    def build(node):
        return (*splits[node], build(2 * node), build(2 * node + 1)) if node in splits else float(leaf.get(node, 0.0))

    return build(1)


def _best_split(hists: dict, names: list[str], cuts: dict):
    """(feature, threshold) of the largest gain, or None; ties go to the first feature and lowest bin."""
    if not hists:
        return None
    G, H, N = (sum(v[i] for v in hists[min(hists)].values()) for i in range(3))
    best = (1e-6, None)
    for f, hist in sorted(hists.items()):
        g = h = n = 0
        for b, t in enumerate(cuts[names[f]]):
            x = hist.get(b, (0, 0, 0))
            g, h, n = g + x[0], h + x[1], n + x[2]
            if min(n, N - n) < MIN_LEAF:
                continue
            gain = g * g / (h + RIDGE) + (G - g) ** 2 / (H - h + RIDGE) - G * G / (H + RIDGE)
            if gain > best[0] + 1e-9:
                best = (gain, (names[f], float(t)))
    return best[1]


def judge(pages: DataFrame, rules: list[Rule], model: Boosted, url: str = "url") -> DataFrame:
    """``pages`` with host, path, rule, score, verdict: the rule's verdict where one fits, else the model's.

    Null, empty and malformed urls have empty host and path and are judged by the model. Columns of those names
    are replaced. Rows never move: what joins them is broadcast.
    """
    host, path = split_url(F.col(url))
    keep = [c for c in pages.columns if c not in ("host", "path", "rule", "score", "verdict")]
    df = pages.select(*keep, host.alias("host"), path.alias("path"))
    values = features(F.col(url), F.col("host"), F.col("path"))
    df = model.with_suffix_rate(df.drop("suffix_rate") if "suffix_rate" not in keep else df.withColumnRenamed("suffix_rate", "__mine"))
    df = df.select("*", F.struct(*[v.alias(k) for k, v in values.items()], F.col("suffix_rate")).alias("__f")).drop("suffix_rate")
    df = df.withColumnRenamed("__mine", "suffix_rate")
    df = df.withColumn("score", F.round(model.score({c: F.col("__f")[c] for c in model.names}), 6)).withColumn("__rule", matched_rule(F.col("host"), F.col("path"), rules))
    learned = F.when(F.col("score") >= BLOCK_SCORE, "block").otherwise("allow")
    return df.select(*keep, "host", "path", F.col("__rule")["name"].alias("rule"), "score", F.coalesce(F.col("__rule")["verdict"], learned).alias("verdict"))

def held_out(labelled: DataFrame, url: str = "url", label: str = "blocked", folds: int = 5, **settings) -> dict[str, float]:
    """Fit on all URLs but those of one hash fold, judge that fold without rules: rows, share to block, precision, recall.

    All copies of a URL are in one fold. Rows without url or label do not count; a ratio of nothing is nan.
    """
    rows = cut(labelled.where(F.col(url).isNotNull() & F.col(label).isNotNull()).select(url, label, (F.pmod(F.xxhash64(F.col(url), F.lit("fold")), F.lit(folds)) == 0).alias("held")))
    model = fit(rows.where("not held").drop("held"), url, label, **settings)
    got, real = F.col("verdict") == "block", F.col(label) == 1
    judged = judge(rows.where("held").drop("held"), [], model, url)
    n, bad, blocked, right = judged.agg(F.count(F.lit(1)), F.count_if(real), F.count_if(got), F.count_if(got & real)).head()
    nan = float("nan")
    return {"rows": n, "to_block": bad / n if n else nan, "precision": right / blocked if blocked else nan, "recall": right / bad if bad else nan}
