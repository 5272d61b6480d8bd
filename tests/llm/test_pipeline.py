"""Pipeline stages on the small tables, each judged on its own input."""

import corpus_pipeline
import pytest

from bisectorder.llm import decontamination, jaccard, secrets, toxicity
from bisectorder.llm.common import table, through_table


@pytest.fixture(scope="module")
def stages(spark, sf):
    docs = table(spark, sf, "documents")
    out = [docs]
    for name, f in corpus_pipeline.STAGES:
        out.append(through_table(f(spark, out[-1], sf), name))
    return out


def test_columns_stay_until_the_last_stage(stages):
    assert all(s.columns == stages[0].columns for s in stages[:-1])


def test_toxic_documents_go_and_others_stay(spark, sf, stages):
    scored = toxicity.score_toxicity(stages[0], table(spark, sf, "labels"))
    kept = {r["doc_id"] for r in scored.collect() if not r["predicted"]}
    assert {r["doc_id"] for r in stages[1].select("doc_id").collect()} == kept


def test_one_document_of_each_class_stays(stages):
    assert stages[2].count() == jaccard.classes(stages[1]).select("class_key").distinct().count()
    assert jaccard.near_duplicates(stages[2]).where("n_links > 0").count() == 0


def test_no_benchmark_item_and_no_secret_is_left(spark, sf, stages):
    assert decontamination.contaminated(stages[3], table(spark, sf, "benchmark")).count() == 0
    assert stages[4].count() == stages[3].count()
    assert secrets.find_secrets(stages[4]).where("n_assign > 0 or n_access > 0 or n_hex > 0").count() == 0


def test_every_document_is_packed(stages):
    assert stages[5].select("doc_id").distinct().count() == stages[4].select("doc_id").distinct().count()
