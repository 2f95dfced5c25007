"""URL filtering: longest-matching rules over an empirical-Bayes host reputation.

Rules name a host and a path; a rule fits its host and all subdomains where the page's path starts
with the rule's, and the longest rule (host and path together; ties: the greater string) wins.
Where none fits, the verdict comes from labelled page outcomes: bad pages are counted per host, and
beta-binomial priors shrink suffix to corpus, registered domain to suffix, host to domain.  A page
is blocked if the lower bound of its host's posterior share of bad pages exceeds ``most_bad``.

A null url, or one without ``://``, has an empty host and path.  Hosts without labels have their
domain's posterior.  No labels at all: everything that no rule blocks is allowed.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Suffixes of two labels under which domains are registered.
TWO_LABEL_SUFFIXES = ("ac.uk", "co.jp", "co.nz", "co.uk", "com.au", "com.br", "com.cn", "com.mx", "gov.uk", "net.au", "or.jp", "org.au", "org.uk")
#: Strengths of a prior, in pages, lie between these.
WEAKEST, STRONGEST = 1.0, 1000.0


@dataclass(frozen=True)
class Rule:
    host: str
    path: str
    verdict: str

    @property
    def name(self) -> str:
        return self.host + self.path


def with_host(pages: DataFrame, url: str = "url") -> DataFrame:
    """pages with host and path; columns of these names are replaced."""
    text = F.col(url).cast("string")
    at = F.instr(text, "://")
    rest = F.when(at > 0, text.substr(at + 3, F.length(text))).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return pages.withColumns({"host": host, "path": F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)})


def with_rule(pages: DataFrame, rules: list[Rule]) -> DataFrame:
    """pages (with host and path) with rule and rule_verdict, null where no rule fits."""
    fits = [
        F.when(
            ((F.col("host") == r.host) | F.col("host").endswith("." + r.host)) & F.col("path").startswith(r.path),
            F.struct(F.lit(len(r.name)).alias("n"), F.lit(r.name).alias("rule"), F.lit(r.verdict).alias("verdict")),
        )
        for r in rules
    ]
    none = F.lit(None).cast("struct<n:int,rule:string,verdict:string>")
    best = F.array_max(F.array(none, *fits))
    return pages.withColumn("_best", best).withColumns({"rule": F.col("_best.rule"), "rule_verdict": F.col("_best.verdict")}).drop("_best")


def with_domain(hosts: DataFrame) -> DataFrame:
    """hosts with domain and suffix."""
    label = F.split("host", r"\.")
    n = F.size(label)
    last_two = F.concat_ws(".", F.slice(label, F.greatest(n - 1, F.lit(1)), 2))
    k = F.when(last_two.isin(*TWO_LABEL_SUFFIXES) & (n > 2), 2).otherwise(1)
    suffix = F.concat_ws(".", F.slice(label, F.greatest(n - k + 1, F.lit(1)), k))
    domain = F.concat_ws(".", F.slice(label, F.greatest(n - k, F.lit(1)), k + 1))
    return hosts.withColumns({"suffix": suffix, "domain": domain})


def _shrunk(level: DataFrame, name: str, out: str) -> DataFrame:
    """level (key, n, bad, prior) with the posterior mean ``out`` and the prior's strength: moments of
    the beta-binomial give the share of variance between the groups."""
    p = F.col("prior")
    moments = level.agg(
        F.sum(F.pow(F.col("bad") - F.col("n") * p, 2)).alias("s"),
        F.sum(F.col("n") * p * (1 - p)).alias("a"),
        F.sum(F.col("n") * (F.col("n") - 1) * p * (1 - p)).alias("b"),
    )
    rho = F.when(F.col("b") > 0, (F.col("s") - F.col("a")) / F.col("b")).otherwise(F.lit(0.0))
    low, high = 1 / (STRONGEST + 1), 1 / (WEAKEST + 1)
    strength = moments.select((1 / F.least(F.greatest(rho, F.lit(low)), F.lit(high)) - 1).alias("strength"))
    joined = level.crossJoin(F.broadcast(strength))  # one row
    return joined.withColumn(out, (F.col("bad") + F.col("strength") * p) / (F.col("n") + F.col("strength")))


def reputation(outcomes: DataFrame, z: float = 1.645) -> DataFrame:
    """(host, n, bad, score, bound) from (host, outcome): outcome 1 bad, 0 good, null not labelled.
    Counts are added before any shuffle, so a hot host costs a row for each task."""
    hosts = with_domain(outcomes.groupBy("host").agg(F.count("outcome").alias("n"), F.coalesce(F.sum("outcome"), F.lit(0)).cast("long").alias("bad")))
    total = hosts.agg(((F.sum("bad") + 0.5) / (F.sum("n") + 1)).alias("prior"))
    sums = lambda keys: hosts.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    suffix = _shrunk(sums(["suffix"]).crossJoin(F.broadcast(total)), "suffix", "mean").select("suffix", F.col("mean").alias("prior"))
    domain = _shrunk(sums(["suffix", "domain"]).join(suffix, "suffix"), "domain", "mean").select("domain", "suffix", F.col("mean").alias("prior"))
    host = _shrunk(hosts.join(domain, ["domain", "suffix"]), "host", "score")
    n = F.col("n") + F.col("strength")
    sd = F.sqrt(F.col("score") * (1 - F.col("score")) / (n + 1))
    return host.select("host", "n", "bad", "score", (F.col("score") - z * sd).alias("bound"))


def judge(pages: DataFrame, labels: DataFrame, rules: list[Rule], id_col: str = "page_id", url: str = "url", label_id: str = "doc_id", good: str = "quality", z: float = 1.645, most_bad: float = 0.5) -> DataFrame:
    """(id, host, path, rule, verdict, n_labelled) for every page; labels (id, 1 good or 0 bad) of some pages."""
    named = with_rule(with_host(pages.select(F.col(id_col), F.col(url).alias("url"))), rules).drop("url")
    known = labels.where(F.col(good).isin(0, 1)).groupBy(F.col(label_id).alias("_id")).agg((1 - F.max(good)).alias("outcome"))
    outcomes = named.join(known, F.col(id_col) == F.col("_id"), "left").select("host", "outcome")
    fame = reputation(outcomes, z).select(F.col("host").alias("_host"), "n", "bound")
    verdict = F.coalesce("rule_verdict", F.when(F.col("bound") > most_bad, "block").otherwise("allow"))
    return named.join(fame, F.col("host") == F.col("_host"), "left").select(id_col, "host", "path", "rule", verdict.alias("verdict"), F.col("n").alias("n_labelled"))
