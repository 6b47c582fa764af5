"""The pipeline against a plain version of its later stages, and stage by stage."""

import collections

import duckdb
import pyarrow as pa

import corpus_pipeline
from recordseam.llm import packing, quality
from recordseam.llm.mixing import OP1_SQL
from tests.conftest import SMALL
from tests.llm import rough
from tests.llm.test_alike import brute
from tests.llm.test_dedup import lower
from tests.llm.test_tokens import check_packed


def test_pipeline_equals_its_plain_version(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    good = corpus_pipeline.good(spark, docs, SMALL).collect()
    texts = collections.defaultdict(list)
    for r in good:
        texts[lower(r.text)].append(r.doc_id)
    exact = {max(ids) for ids in texts.values()}
    near = set(brute({r.doc_id: r.text for r in good if r.doc_id in exact}).values())
    stays = duckdb.connect()
    stays.register("given", pa.table({"doc_id": sorted(near)}))
    stays.sql(f"create view documents as select d.* from '{SMALL}/documents.parquet' d join given using (doc_id)")
    copies = {i: n for i, n in stays.sql(f"select doc_id, copies from ({OP1_SQL})").fetchall() if n}
    rows = corpus_pipeline.run(spark, SMALL).collect()
    taken = collections.Counter(r.doc_id for r in rows if r.start == 0)
    assert taken == copies
    by_id = {r.doc_id: r.text for r in good}
    assert check_packed(rows, [(i, by_id[i]) for i, n in taken.items() for _ in range(n)]) < 0.05


def test_every_stage_but_the_last_returns_the_columns_of_documents(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, SMALL)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert sorted(out.columns) == sorted(docs.columns), name
        out.write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")


def test_stages_on_rough_rows_and_nothing(spark):
    for docs in (rough.frame(spark).drop("size"), rough.empty(spark).drop("size")):
        for _, stage in corpus_pipeline.STAGES:
            stage(spark, docs, SMALL).count()


def test_good_documents_stay(spark):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    kept = quality.keep_good(docs, labels).join(labels, "doc_id")
    clean = labels.filter("quality = 1 and toxic = 0").count()
    assert kept.filter("quality = 1 and toxic = 0").count() > 0.97 * clean
    assert packing.LENGTH == 2048
