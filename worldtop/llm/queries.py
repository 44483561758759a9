"""Registered queries of the pipeline operators, with production parameters, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from worldtop.llm import ann, decontam, html_text, language, mixing, near_dup, quality, suffix_dedup, toxicity, url_filter

#: Rules of op1: verdict, host, path.
URL_RULES = [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]

#: The mixture of op10.
MIX = mixing.Mix(per_mille=600, max_epochs=2, seed=13, weights={"domain": {"d0": 4, "d1": 3, "d2": 2, "d3": 1}, "lang": {"en": 4, "de": 3, "fr": 2, "es": 2}})


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.filter_urls(table(spark, sf_dir, "pages"), URL_RULES)


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.digest(table(spark, sf_dir, "documents"))


def op4_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"), every=20, k=20)


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"), width=4, per_cent=80)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract_pages(table(spark, sf_dir, "pages"))


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(table(spark, sf_dir, "documents"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.select(table(spark, sf_dir, "documents"), MIX).select("doc_id", "domain", "lang", "source", "epoch", "tokens")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_url_filter": op1_url_filter,
    "op2_quality": op2_quality,
    "op3_suffix_dedup": op3_suffix_dedup,
    "op4_nearest_neighbours": op4_nearest_neighbours,
    "op5_decontamination": op5_decontamination,
    "op6_near_duplicates": op6_near_duplicates,
    "op7_toxicity": op7_toxicity,
    "op8_html_text": op8_html_text,
    "op9_language": op9_language,
    "op10_mixing": op10_mixing,
}

ORACLES: dict[str, str] = {
    "op1_url_filter": r"""
        with parsed as (
            select row_number() over () as n, page_id,
                translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
                regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) as path
            from pages),
        rules(verdict, rule_host, rule_path) as (values
            ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'), ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')),
        fits as (
            select n, verdict, rule_host || rule_path as rule, row_number() over (partition by n order by length(rule_host || rule_path) desc) as place
            from parsed join rules on (host = rule_host or ends_with(host, '.' || rule_host)) and starts_with(path, rule_path))
        select page_id, host, path, rule, coalesce(verdict, 'allow') as verdict
        from parsed left join (select * from fits where place = 1) using (n)""",
    "op5_decontamination": r"""
        with docs as (select doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{M}\p{N}]+') as w from documents),
        sh as (
            select doc_id, total, i as pos, array_to_string(w[i + 1 : i + 5], ' ') as s
            from (select doc_id, w, greatest(len(w) - 4, 1) as total, unnest(range(greatest(len(w) - 4, 1))) as i from docs where len(w) > 0)),
        items as (select item_id, regexp_extract_all(lower(text), '[\p{L}\p{M}\p{N}]+') as w from benchmark),
        ish as (
            select item_id, m, array_to_string(w[i + 1 : i + 5], ' ') as s
            from (select item_id, w, greatest(len(w) - 4, 1) as m, unnest(range(greatest(len(w) - 4, 1))) as i from items where len(w) > 0)),
        counts as (select item_id, m, s, count(*) as c from ish group by all),
        hits as (select distinct doc_id, total, item_id, m, pos from sh join counts using (s)),
        starts as (select distinct doc_id, item_id, m, least(total, m) as size, unnest(range(greatest(pos - m + 1, 0), least(pos, greatest(total - m, 0)) + 1)) as start from hits),
        overlap as (
            select doc_id, item_id, m, size, start, sum(least(n, c)) as common
            from (select st.doc_id, item_id, m, size, start, s, count(*) as n from starts st join sh on sh.doc_id = st.doc_id and pos >= start and pos < start + size group by all)
            join counts using (item_id, m, s) group by all),
        best as (
            select doc_id, item_id, max(common / (size + m - common)) as similarity from overlap
            where common / (size + m - common) >= 0.8 group by all),
        per as (select doc_id, count(*) as n_items, arg_max(item_id, similarity * 1e6 - item_id / 1e6) as item_id, max(similarity) as similarity from best group by doc_id)
        select doc_id, n_items is not null as contaminated, coalesce(n_items, 0) as n_items, item_id, round(similarity, 6) as similarity
        from documents left join per using (doc_id)""",
    "op10_mixing": r"""
        with recursive rows_ as (
            select doc_id, 'd' || coalesce(cast(try_cast(nullif(regexp_extract(source, '([0-9]{1,9})$', 1), '') as bigint) % 4 as varchar), '-') as domain,
                coalesce(lang, 'none') as lang, coalesce(source, 'none') as source, coalesce(text, '') as text,
                coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) as tokens
            from documents),
        leaves as (select domain, lang, source, cast(sum(tokens) as bigint) as held, cast(sum(tokens) * 2 as bigint) as supply from rows_ group by all),
        total as (select cast(sum(held) as bigint) * 600 // 1000 as budget from leaves),
        d0 as (
            select domain, cast(sum(supply) as bigint) as supply, case domain when 'd0' then 4 when 'd1' then 3 when 'd2' then 2 else 1 end as weight, any_value(budget) as budget
            from leaves, total group by domain),
        d1 as (
            select *, coalesce(sum(supply) over (order by supply / weight, domain rows between unbounded preceding and 1 preceding), 0) as held,
                sum(weight) over (order by supply / weight, domain rows between current row and unbounded following) as heavy from d0),
        d2 as (select *, supply * heavy <= (budget - held) * weight as whole from d1),
        d3 as (
            select domain, case when whole then supply else cast((budget - sum(case when whole then supply else 0 end) over ()) * weight // sum(case when whole then 0 else weight end) over () as bigint) end as budget
            from d2),
        l0 as (
            select domain, lang, cast(sum(supply) as bigint) as supply, case lang when 'en' then 4 when 'de' then 3 when 'fr' then 2 when 'es' then 2 else 1 end as weight, any_value(d3.budget) as budget
            from leaves join d3 using (domain) group by domain, lang),
        l1 as (
            select *, coalesce(sum(supply) over (partition by domain order by supply / weight, lang rows between unbounded preceding and 1 preceding), 0) as held,
                sum(weight) over (partition by domain order by supply / weight, lang rows between current row and unbounded following) as heavy from l0),
        l2 as (select *, supply * heavy <= (budget - held) * weight as whole from l1),
        l3 as (
            select domain, lang, case when whole then supply else cast((budget - sum(case when whole then supply else 0 end) over (partition by domain)) * weight
                // sum(case when whole then 0 else weight end) over (partition by domain) as bigint) end as budget
            from l2),
        s0 as (select domain, lang, source, leaves.held as own, supply, 1 as weight, l3.budget from leaves join l3 using (domain, lang)),
        s1 as (
            select *, coalesce(sum(supply) over (partition by domain, lang order by supply / weight, source rows between unbounded preceding and 1 preceding), 0) as held,
                sum(weight) over (partition by domain, lang order by supply / weight, source rows between current row and unbounded following) as heavy from s0),
        s2 as (select *, supply * heavy <= (budget - held) * weight as whole from s1),
        s3 as (
            select domain, lang, source, own, case when whole then supply else cast((budget - sum(case when whole then supply else 0 end) over (partition by domain, lang)) * weight
                // sum(case when whole then 0 else weight end) over (partition by domain, lang) as bigint) end as budget
            from s2),
        plan as (select domain, lang, source, budget // own as full_, budget % own as rest from s3 where own > 0 and budget > 0),
        dealt as (
            select r.*, full_, rest, epoch,
                ((((coalesce(doc_id, 0) % 2147483647) * 48271 + epoch * 69621 + 13 * 16807) % 2147483647) * (((coalesce(doc_id, 0) % 2147483647) * 48271 + epoch * 69621 + 13 * 16807) % 2147483647)) % 2147483647 as place
            from rows_ r join plan using (domain, lang, source), (values (0), (1), (2)) e(epoch)
            where epoch <= full_),
        summed as (select *, sum(tokens) over (partition by domain, lang, source, epoch order by place, doc_id, tokens, text rows between unbounded preceding and current row) as upto from dealt)
        select doc_id, domain, lang, source, epoch, tokens from summed where epoch < full_ or rest > 0 and upto <= rest""",
}
