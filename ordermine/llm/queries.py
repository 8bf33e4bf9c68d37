"""The registered queries of the document operators and their SQL twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from ordermine.llm import decontam, langid, licenses, linededup, mixing, pii, quality, rules, sharding, simhash
from ordermine.storage import load


def op1_line_dedup(spark, sf_dir):
    return linededup.summary(load(spark, sf_dir, "documents"), min_docs=10)


def op2_simhash_neardup(spark, sf_dir):
    found = simhash.cluster(load(spark, sf_dir, "documents"), words=3, radius=3, seed=42)
    return found.select("doc_id", F.lpad(F.lower(F.hex("bits")), 16, "0").alias("fingerprint"), "component_id")


def op3_decontaminate(spark, sf_dir):
    return decontam.matches(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def op4_personal_data(spark, sf_dir):
    return pii.find(load(spark, sf_dir, "documents"))


def op5_license_scan(spark, sf_dir):
    return licenses.scan(load(spark, sf_dir, "documents"))


def op6_shard_balanced(spark, sf_dir):
    return sharding.assign(load(spark, sf_dir, "documents"), shards=24)


def op7_language_id(spark, sf_dir):
    docs = load(spark, sf_dir, "documents")
    return langid.predict(docs, langid.train(docs))


def op8_mix_sources(spark, sf_dir):
    plan = mixing.plan_mix(load(spark, sf_dir, "documents"))
    return plan.select("doc_id", "size", "source_size", "target", "taken")


def op9_quality_rules(spark, sf_dir):
    return rules.judge(load(spark, sf_dir, "documents"))


def op10_quality_classifier(spark, sf_dir):
    docs = load(spark, sf_dir, "documents")
    graded = quality.grade(docs.select("doc_id", "text"), quality.train(docs, load(spark, sf_dir, "labels")))
    return graded.drop("text")


QUERIES = {f.__name__: f for f in (op1_line_dedup, op2_simhash_neardup, op3_decontaminate, op4_personal_data, op5_license_scan, op6_shard_balanced, op7_language_id, op8_mix_sources, op9_quality_rules, op10_quality_classifier)}
SQL = {
    "op1_line_dedup": linededup.SQL,
    "op5_license_scan": licenses.sql(),
    "op8_mix_sources": mixing.SQL,
    "op9_quality_rules": rules.SQL,
}
