"""One query for each corpus operator, over its whole table, with the operator's defaults."""

from __future__ import annotations

from collections.abc import Callable

from relmine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmine.llm import bpe, decontam, folds, langid, matroska, ngram_join, pii, quality, substring, toxicity, url_filter

RANKS = "byte_bpe_50k.tiktoken"
RULES = [url_filter.Rule(*r) for r in (("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block"))]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels, out = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), folds.held_out()
    model = toxicity.fit(docs.where(~out), labels.where(~out))
    return toxicity.score(docs, model).select("doc_id", out.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages"), table(spark, sf_dir, "labels"), RULES)


def op4_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.pseudonymise(table(spark, sf_dir, "documents")).select("doc_id", "text", "n_entities")


def op5_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.similar(table(spark, sf_dir, "documents"), n=4, threshold=85)


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, pattern = _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN
    return bpe.digests(bpe.encode(table(spark, sf_dir, "documents"), path, pattern), path, pattern)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, out = table(spark, sf_dir, "documents"), folds.held_out()
    found = langid.predict(docs, langid.train(docs.where(~out)))
    return found.select("doc_id", out.alias("held_out"), "lang_pred", "score", "n_langs", "mixture")


def op8_matroska(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matroska.digests(matroska.features(matroska.store(table(spark, sf_dir, "documents"))))


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring.remove_repeats(table(spark, sf_dir, "documents"), 13)
    return found.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept"), 256).alias("kept_sha256"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs, quality.fit(docs)).select("doc_id", "quality_score", "keep")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_toxicity": op1_toxicity,
    "op2_decontamination": op2_decontamination,
    "op3_url_filter": op3_url_filter,
    "op4_pii_surrogates": op4_pii_surrogates,
    "op5_ngram_join": op5_ngram_join,
    "op6_byte_bpe": op6_byte_bpe,
    "op7_language_id": op7_language_id,
    "op8_matroska": op8_matroska,
    "op9_substring_dedup": op9_substring_dedup,
    "op10_quality": op10_quality,
}

_PRIOR = "(1 / least(greatest(case when b > 0 then (s - a) / b else 0 end, 1 / 1001.0::double), 0.5::double) - 1)"
_MOMENTS = "sum(pow(bad - n * prior, 2)) as s, sum(n * prior * (1 - prior)) as a, sum(n * (n - 1) * prior * (1 - prior)) as b"

ORACLES: dict[str, str] = {
    "op3_url_filter": rf"""
        with rests as (
            select page_id, case when instr(url, '://') > 0 then substr(url, instr(url, '://') + 3) else '' end as rest from pages),
        named as (
            select page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
                regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from rests),
        rules(rule_host, rule_path, said) as (values {", ".join(f"('{r.host}', '{r.path}', '{r.verdict}')" for r in RULES)}),
        fits as (
            select page_id, max_by(rule_host || rule_path, length(rule_host || rule_path)) as rule, max_by(said, length(rule_host || rule_path)) as said
            from named join rules on (host = rule_host or ends_with(host, '.' || rule_host)) and starts_with(path, rule_path) group by page_id),
        known as (select doc_id, 1 - max(quality) as outcome from labels where quality in (0, 1) group by doc_id),
        hosts as (
            select host, count(outcome) as n, coalesce(sum(outcome), 0) as bad, split_part(host, '.', -1) as suffix,
                array_to_string(string_split(host, '.')[-2:], '.') as domain
            from named left join known on page_id = doc_id group by host),
        total as (select (sum(bad) + 0.5) / (sum(n) + 1) as prior from hosts),
        suffixes as (select suffix, sum(n) as n, sum(bad) as bad, any_value(prior) as prior from hosts, total group by suffix),
        suffix_fit as (select {_PRIOR} as strength from (select {_MOMENTS} from suffixes)),
        suffix_means as (select suffix, (bad + strength * prior) / (n + strength) as prior from suffixes, suffix_fit),
        domains as (
            select domain, suffix, sum(n) as n, sum(bad) as bad, any_value(prior) as prior from hosts join suffix_means using (suffix) group by domain, suffix),
        domain_fit as (select {_PRIOR} as strength from (select {_MOMENTS} from domains)),
        domain_means as (select domain, suffix, (bad + strength * prior) / (n + strength) as prior from domains, domain_fit),
        placed as (select host, n, bad, prior from hosts join domain_means using (domain, suffix)),
        host_fit as (select {_PRIOR} as strength from (select {_MOMENTS} from placed)),
        scored as (select host, n, strength, (bad + strength * prior) / (n + strength) as score from placed, host_fit),
        bounds as (select host, n, score - 1.645 * sqrt(score * (1 - score) / (n + strength + 1)) as bound from scored)
        select page_id, host, path, rule, coalesce(said, case when bound > 0.5 then 'block' else 'allow' end) as verdict, n::bigint as n_labelled
        from named left join fits using (page_id) left join bounds using (host)""",
    "op5_ngram_join": r"""
        with recursive texts as (
            select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as ws
            from documents),
        shingles as (
            select distinct doc_id, array_to_string(ws[i:i + 3], ' ') as g
            from (select doc_id, ws, unnest(range(1, greatest(len(ws) - 2, 2))) as i from texts where len(ws) > 0)),
        sizes as (select doc_id, count(*) as n from shingles group by doc_id),
        pairs as (
            select a.doc_id as x, b.doc_id as y, count(*) as c from shingles a join shingles b using (g) where a.doc_id <> b.doc_id group by 1, 2),
        links as (
            select x, y from pairs join sizes a on a.doc_id = x join sizes b on b.doc_id = y where 100 * c >= 85 * (a.n + b.n - c)),
        reach as (
            select doc_id, doc_id as r from documents
            union
            select reach.doc_id, y from reach join links on r = x)
        select doc_id, coalesce(any_value(n), 0)::bigint as n_shingles, min(r) as component_id
        from reach left join sizes using (doc_id) group by doc_id""",
    "op9_substring_dedup": r"""
        with texts as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as ws from documents),
        windows as (
            select doc_id, i, array_to_string(ws[i:i + 12], ' ') as g
            from (select doc_id, ws, unnest(range(1, len(ws) - 11)) as i from texts)),
        firsts as (select g, min(doc_id) as least from windows group by g),
        gone as (
            select distinct doc_id, i + unnest(range(0, 13)) as p
            from windows join firsts using (g) where doc_id > least),
        placed as (select doc_id, unnest(range(1, len(ws) + 1)) as p, unnest(ws) as word from texts),
        left_over as (
            select doc_id, count(*) as n_kept, string_agg(word, ' ' order by p) as kept
            from placed anti join gone using (doc_id, p) group by doc_id)
        select doc_id, len(ws)::bigint as n_words, (len(ws) - coalesce(n_kept, 0))::bigint as n_removed,
            sha256(coalesce(kept, '')) as kept_sha256
        from texts left join left_over using (doc_id)""",
}
