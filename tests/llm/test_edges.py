"""Every operator takes odd and empty tables without failing, and returns whole results."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from roundgraph.llm import decontamination, licenses, near_duplicates, packing, pii, quality, secrets, sketches, token_files

BY_DOCUMENT = {
    "licenses": licenses.scan_licenses,
    "secrets": secrets.scan_secrets,
    "pii": pii.scan_pii,
    "sketches": sketches.edited_fingerprints,
    "near": near_duplicates.near_duplicates,
    "quality": quality.classify,
    "tokens": token_files.token_file_roundtrip,
}


@pytest.mark.parametrize("name", BY_DOCUMENT)
def test_a_row_for_each_row(name, odd):
    found = BY_DOCUMENT[name](odd)
    assert sorted(map(str, (r.doc_id for r in found.select("doc_id").collect()))) == sorted(map(str, (r.doc_id for r in odd.collect())))


@pytest.mark.parametrize("name", BY_DOCUMENT)
def test_empty_table(name, odd):
    assert BY_DOCUMENT[name](odd.where("false")).count() == 0


def test_decontamination_of_odd_tables(odd, items):
    assert decontamination.decontamination_report(odd, items).count() == odd.count()
    assert decontamination.decontamination_report(odd, items.where("false")).where("contaminated").count() == 0
    assert decontamination.decontamination_report(odd.where("false"), items).count() == 0
    left = decontamination.decontaminated(odd, items)
    assert left.columns == odd.columns and left.count() == odd.count() - 3


def test_packing_of_odd_tables(odd):
    assert packing.packed_digests(odd).where("piece = 0").count() == odd.count()


def test_copies_leave_one(odd):
    kept = near_duplicates.deduplicated(odd)
    assert kept.columns == odd.columns
    assert kept.where("text like 'same text%'").count() == 1
    assert kept.where(F.col("doc_id").isNull()).count() == 1


def test_pipeline_on_an_empty_table(spark, odd, small):
    docs = odd.where("false")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, small)
    assert docs.count() == 0
