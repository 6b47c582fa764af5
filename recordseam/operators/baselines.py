"""The baselines over pages, in the schema of the miner's records."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recordseam.functions import baselines
from recordseam.functions.markup import elements, numbered
from recordseam.operators.dom import per_row
from recordseam.options import MinerOptions
from recordseam.plans.pipeline import RECORDS, fields

DEFAULT = MinerOptions()


def _rows(page_id, found, regions):
    for n, r in enumerate(regions, 1):
        for k, (start, size) in enumerate(r.spans, 1):
            yield page_id, n, k, "exact", 1.0, start, start + size - 1, fields(found, start, size)


def baseline_segments(pages: DataFrame, max_span: int = 5, max_dist: float = 0.3, opts: MinerOptions = DEFAULT) -> DataFrame:
    """Records by comparing consecutive segments pair by pair."""

    def of(page_id, page):
        found = elements(page, opts)
        seq, _ = numbered([e.path for e in found])
        return _rows(page_id, found, baselines.segment_regions(found, seq, max_span, max_dist))

    return per_row(pages, RECORDS, of, "page_id", "html")


def baseline_clustering(pages: DataFrame, eps: float = 0.1, min_paths: int = 2, opts: MinerOptions = DEFAULT) -> DataFrame:
    """Records by spectral clustering of the paths' signals."""

    def of(page_id, page):
        found = elements(page, opts)
        seq, _ = numbered([e.path for e in found])
        return _rows(page_id, found, baselines.cluster_regions(found, seq, eps, min_paths))

    return per_row(pages, RECORDS, of, "page_id", "html")


PATTERNS = "page_id long, region_id int, pattern array<int>, n_records int, text_len long"


def cluster_patterns(pages: DataFrame, eps: float = 0.1, min_paths: int = 2, opts: MinerOptions = DEFAULT) -> DataFrame:
    def of(page_id, page):
        found = elements(page, opts)
        seq, _ = numbered([e.path for e in found])
        return ((page_id, n, list(r.pattern), len(r.spans), r.text_len) for n, r in enumerate(baselines.cluster_regions(found, seq, eps, min_paths), 1))

    return per_row(pages, PATTERNS, of, "page_id", "html")


def segment_patterns(pages: DataFrame, max_span: int = 5, max_dist: float = 0.3, opts: MinerOptions = DEFAULT) -> DataFrame:
    """The first segment of each run as its pattern."""

    def of(page_id, page):
        found = elements(page, opts)
        seq, _ = numbered([e.path for e in found])
        return ((page_id, n, list(r.pattern), len(r.spans), r.text_len) for n, r in enumerate(baselines.segment_regions(found, seq, max_span, max_dist), 1))

    return per_row(pages, PATTERNS, of, "page_id", "html")


def corpus_path_clusters(similarities: DataFrame, k: int = 4) -> DataFrame:
    """Clusters of a corpus-wide path similarity (path_a, path_b, sim) by power iteration: id, cluster. For whole sites, where no matrix fits."""
    from pyspark.ml.clustering import PowerIterationClustering

    edges = similarities.select(F.col("path_a").cast("long").alias("src"), F.col("path_b").cast("long").alias("dst"), F.col("sim").alias("weight"))
    return PowerIterationClustering(k=k, maxIter=20, weightCol="weight").assignClusters(edges)
