"""URL filters: longest-match rules, and gradient-boosted trees on lexical features for what no rule covers.

DataFrame functions and Spark's own tree learner only.  The trees are learned from URLs that the rules label, on a
sample of bounded size, and then become one column expression, so scoring runs inside generated code.

Defined results: a null URL or one without ``://`` has empty host and path, matches no rule, and is judged by the trees
like any other; rows with a null id keep it.  Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.ml.classification import GBTClassificationModel, GBTClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stash

#: At most so many labelled URLs are learned from: those with the smallest hash.
SAMPLE_ROWS = 20_000


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path


def parse_rules(lines: Sequence[str]) -> list[Rule]:
    """Lines like ``block net/`` or ``allow example.net/en/``."""
    rules = []
    for line in lines:
        verdict, _, target = line.strip().partition(" ")
        host, slash, path = target.strip().partition("/")
        if verdict not in ("block", "allow") or not host:
            raise ValueError(f"not a rule: {line!r}")
        rules.append(Rule(verdict, host.lower(), slash + path))
    return rules


def ascii_lower(text: Column) -> Column:
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.translate(text, upper, upper.lower())


def with_host_path(pages: DataFrame, url_col: str = "url") -> DataFrame:
    url = F.coalesce(F.col(url_col).cast("string"), F.lit(""))
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(_u, instr(_u, '://') + 3)")).otherwise("")
    frame = pages.withColumn("_u", url).withColumn("_rest", rest)
    host = F.regexp_extract("_rest", r"^[^/?#]*", 0)
    path = F.regexp_extract(F.expr("substring(_rest, length(_host) + 1)"), r"^[^?#]*", 0)
    return frame.withColumn("_host", host).withColumn("path", path).withColumn("host", ascii_lower(F.col("_host"))).drop("_host", "_rest")


def rule_of(rules: Sequence[Rule], host: Column, path: Column) -> Column:
    """The longest fitting rule's name, or null."""
    found = F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: len(r.name)):  # later, longer ones win
        fits = ((host == rule.host) | host.endswith("." + rule.host)) & path.startswith(rule.path)
        found = F.when(fits, F.lit(rule.name)).otherwise(found)
    return found


#: Suffixes of a host whose statistics the trees see, by their number of labels.
SUFFIXES = {"suffix": 1, "domain": 2}
FEATURES = [
    "url_length", "host_length", "path_length", "depth", "labels", "digit_ratio", "host_digit_ratio", "upper_ratio",
    "mark_ratio", "parameters", "query_length", "has_fragment", "is_secure", "host_entropy", "path_entropy",
    *(f"{name}_{kind}" for name in SUFFIXES for kind in ("rate", "count")),
]


def _ratio(text: Column, pattern: str) -> Column:
    return F.regexp_count(text, F.lit(pattern)) / F.greatest(F.length(text), F.lit(1))


def _entropy(text: Column) -> Column:
    """Bits per character of the text's own distribution of characters; 0 for an empty one."""
    n = F.greatest(F.length(text), F.lit(1)).cast("double")
    different = F.array_distinct(F.filter(F.split(text, ""), lambda c: c != ""))
    shares = F.transform(different, lambda c: (F.length(text) - F.length(F.replace(text, c, F.lit("")))) / n)
    return F.aggregate(shares, F.lit(0.0), lambda acc, p: acc - p * F.log2(p))


def lexical(pages: DataFrame) -> DataFrame:
    """Adds the lexical features but the suffix statistics; needs _u, host, path."""
    u, host, path = F.col("_u"), F.col("host"), F.col("path")
    query = F.regexp_extract(u, r"\?([^#]*)", 1)
    made = {
        "url_length": F.length(u), "host_length": F.length(host), "path_length": F.length(path),
        "depth": F.regexp_count(path, F.lit("/[^/]+")), "labels": F.regexp_count(host, F.lit(r"\.")),
        "digit_ratio": _ratio(u, "[0-9]"), "host_digit_ratio": _ratio(host, "[0-9]"), "upper_ratio": _ratio(u, "[A-Z]"),
        "mark_ratio": _ratio(u, "[^A-Za-z0-9]"), "parameters": F.regexp_count(query, F.lit("[^&]+")), "query_length": F.length(query),
        "has_fragment": F.contains(u, F.lit("#")).cast("int"), "is_secure": u.startswith("https://").cast("int"),
        "host_entropy": _entropy(host), "path_entropy": _entropy(path),
    }
    ends = {name: F.substring_index(host, ".", -labels) for name, labels in SUFFIXES.items()}
    return pages.withColumns({name: column.cast("double") for name, column in made.items()} | ends)


#: Rows of a table of suffixes up to which it is broadcast; a larger one is joined by a shuffle.
FEW_SUFFIXES = 100_000


def with_suffix_rates(rows: DataFrame, labelled: DataFrame, overall: float) -> DataFrame:
    """Adds, for each kind of suffix, the smoothed share of blocked ones among the labelled URLs that have it and the
    logarithm of their number; suffixes that none has get the overall share and 0."""
    for name in SUFFIXES:
        stats = labelled.groupBy(F.col(name).alias("_end")).agg(F.count("*").alias("_n"), F.sum("label").alias("_bad"))
        stats = stash(stats.select("_end", ((F.col("_bad") + 4 * overall) / (F.col("_n") + 4.0)).alias("_rate"), F.log1p("_n").alias("_count")), "url-suffixes")
        few = stats.limit(FEW_SUFFIXES + 1).count() <= FEW_SUFFIXES
        joined = rows.join(F.broadcast(stats) if few else stats, F.col(name) == F.col("_end"), "left")
        rows = joined.withColumns({f"{name}_rate": F.coalesce("_rate", F.lit(overall)), f"{name}_count": F.coalesce("_count", F.lit(0.0))}).drop("_end", "_rate", "_count")
    return rows


def tree_column(model: GBTClassificationModel) -> Column:
    """The boosted trees' margin as one expression over the feature columns."""

    def of(node) -> Column:
        if node.numDescendants() == 0:
            return F.lit(float(node.prediction()))
        split = node.split()
        at = F.col(FEATURES[split.featureIndex()]) <= F.lit(float(split.threshold()))
        return F.when(at, of(node.leftChild())).otherwise(of(node.rightChild()))

    total = F.lit(0.0)
    for tree, weight in zip(model._java_obj.trees(), model.treeWeights, strict=True):
        total = total + of(tree.rootNode()) * F.lit(float(weight))
    return total


def judge_urls(
    pages: DataFrame,
    rules: Sequence[Rule],
    id_col: str = "page_id",
    url_col: str = "url",
    sample_rows: int = SAMPLE_ROWS,
    trees: int = 12,
    depth: int = 4,
) -> DataFrame:
    """page_id, host, path, rule, verdict, block_score (0 to 1; null where a rule decides).

    Suffix statistics count every labelled URL and every suffix; the trees learn from at most ``sample_rows`` of them.
    """
    rows = with_host_path(pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("_url")), "_url")
    rows = rows.withColumn("rule", rule_of(rules, F.col("host"), F.col("path")))
    verdicts = [F.lit(x) for rule in rules for x in (rule.name, rule.verdict)]
    by_rule = F.create_map(*verdicts)[F.col("rule")] if verdicts else F.lit(None).cast("string")
    rows = lexical(rows.withColumn("by_rule", by_rule))
    label = F.when(F.col("by_rule") == "block", 1.0).when(F.col("by_rule") == "allow", 0.0)
    plain = [name for name in FEATURES if name.rsplit("_", 1)[0] not in SUFFIXES]
    labelled = stash(rows.withColumn("label", label).where("label IS NOT NULL").select("page_id", "_u", *SUFFIXES, *plain, "label"), "url-labelled", compact=True)
    total = labelled.agg(F.count("*").alias("n"), F.sum("label").alias("bad")).first()
    overall = ((total["bad"] or 0.0) + 1.0) / (total["n"] + 2.0)
    rows = with_suffix_rates(rows, labelled, overall)
    # Trees see the suffixes of half of the sample only, so that they also learn what the rest of a URL tells.
    hidden = F.pmod(F.xxhash64("_u"), F.lit(2)) == 0
    sample = with_suffix_rates(labelled.orderBy(F.xxhash64("_u"), "page_id").limit(sample_rows), labelled, overall)
    unknown = {"rate": F.lit(overall), "count": F.lit(0.0)}
    sample = sample.withColumns({f"{name}_{kind}": F.when(hidden, none).otherwise(F.col(f"{name}_{kind}")) for name in SUFFIXES for kind, none in unknown.items()})
    seen = {r["label"] for r in labelled.select("label").distinct().collect()}  # two values at most
    if seen == {0.0, 1.0}:
        sample = stash(sample.select(*FEATURES, "label"), "url-sample")
        vectors = VectorAssembler(inputCols=FEATURES, outputCol="features").transform(sample).select("features", "label")
        model = GBTClassifier(maxIter=trees, maxDepth=depth, stepSize=0.3, seed=7, cacheNodeIds=False).fit(vectors)
        margin = tree_column(model)
    else:  # nothing to tell apart: the one label seen, or block nothing
        margin = F.lit(1.0 if seen == {1.0} else -1.0)
    score = 1.0 / (1.0 + F.exp(-2.0 * F.col("_margin")))
    judged = rows.withColumn("_margin", margin)
    verdict = F.coalesce(F.col("by_rule"), F.when(F.col("_margin") > 0, "block").otherwise("allow"))
    return judged.select("page_id", "host", "path", "rule", verdict.alias("verdict"), F.when(F.col("by_rule").isNull(), score).alias("block_score"))
