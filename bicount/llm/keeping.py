"""Row filters by a verdict on the text, with every column kept as it is.

Defined results: a null text is judged as the empty text. The classifier scores it by its
intercept; the rules reject it (fewer than 20 words); it is near to no other document and
holds no benchmark passage, so the last two filters keep it. Repeated rows with an id are
judged alike and become one row in ``one_of_each_group``, where rows without an id stay.
Ties between equal rows don't show, as these are equal; empty tables stay empty; further
columns, whatever their names, are carried along.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm import bytescan as bs
from bicount.llm import decontaminate, minmax_dedup, quality_fm, quality_rules
from bicount.llm.store import ship


def _filtered(docs: DataFrame, text_col: str, verdict: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> DataFrame:
    """Rows whose text's verdict, from flat bytes and offsets, is true."""
    ship(docs.sparkSession)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = [verdict(data, off) for _, _, data, off in bs.chunked(*bs.flat_bytes(batch.column(at)))]
            if ok:
                yield batch.filter(pa.array(np.concatenate(ok)))

    return docs.mapInArrow(run, docs.schema)


def good_by_classifier(docs: DataFrame, labels: DataFrame, text_col: str = "text") -> DataFrame:
    """Documents that the factorisation machine, trained on labelled ones, doesn't reject."""
    model = docs.sparkSession.sparkContext.broadcast(quality_fm.fit(docs, labels, text_col=text_col))
    return _filtered(docs, text_col, lambda data, off: model.value.probability(*quality_fm.features(data, off)) >= quality_fm.CUT)


def good_by_rules(docs: DataFrame, trusted: DataFrame, text_col: str = "text", buckets: int = quality_rules.BUCKETS) -> DataFrame:
    """Documents that pass the base rules and the likelihood-ratio threshold."""
    ratios = quality_rules.log_ratios(quality_rules.corpus_counts(docs, trusted, text_col=text_col, buckets=buckets))
    return _filtered(docs, text_col, lambda data, off: quality_rules.judge(data, off, ratios, quality_rules.THRESHOLD)["kept"])


def one_of_each_group(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Documents that stand for their near-duplicate group: its smallest id.

    Rows that repeat an id count as one document. Rows without an id stay.
    """
    found = minmax_dedup.near_duplicates(docs, size, percent, id_col, text_col).where("doc_id is not null")
    gone = found.where("not kept").select(F.col("doc_id").alias(id_col)).distinct()
    kept = docs.join(gone.hint("merge"), id_col, "left_anti").select(docs.columns)
    repeated = docs.groupBy(id_col).count().where(f"count > 1 and {id_col} is not null").limit(1).count()
    if repeated:
        kept = kept.where(F.col(id_col).isNull()).unionByName(kept.where(F.col(id_col).isNotNull()).dropDuplicates([id_col]))
    return kept


def without_benchmark(docs: DataFrame, items: DataFrame, text_col: str = "text") -> DataFrame:
    """Documents without a benchmark passage."""
    for block in decontaminate.blocks(items, "item_id", "text"):
        shared = docs.sparkSession.sparkContext.broadcast(decontaminate.Index.of(block))  # at most BLOCK characters

        def clean(data: np.ndarray, off: np.ndarray, shared=shared) -> np.ndarray:
            texts = [decontaminate.normal(bytes(data[a:b]).decode("utf-8", "replace")) for a, b in zip(off[:-1], off[1:], strict=True)]
            ok = np.ones(len(texts), bool)
            ok[[d for d, *_ in decontaminate.matches(shared.value, texts)]] = False
            return ok

        docs = _filtered(docs, text_col, clean)
    return docs
