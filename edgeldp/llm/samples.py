"""Bounded, repeatable samples of labelled documents, on which classifiers are fitted."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .arrays import buffers


#: Labelled ids that are looked up for each text that is wanted.
SPARE = 2


def remainder(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id's decimal text modulo ``modulus``; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))), F.lit(modulus))


def labelled(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held: int, rows: int, text_bytes: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Bytes, offsets and labels of at most ``rows`` texts for each label, and the log odds of label 1 among all labels less those in the sample.

    Ids are chosen among the labels before any text is read, SPARE times as many
    as wanted, since texts may be missing or too long.  Only rows outside the held-out remainder take part, with texts of at most
    ``text_bytes`` bytes, so the driver gets 2 * rows * text_bytes bytes at most.
    Which rows these are depends on a hash of the id and nothing else.
    """
    known = labels.select("doc_id", F.col(label).cast("int").alias("label")).where(F.col("label").isin(0, 1)).dropDuplicates(["doc_id"])
    known = known.where(remainder(F.col("doc_id"), modulus) != held)
    order = F.xxhash64("doc_id", F.lit(seed))
    wide = [known.where(F.col("label") == k).orderBy(order, "doc_id").limit(SPARE * rows) for k in (0, 1)]
    texts = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).where(F.octet_length("text") <= text_bytes)
    both = texts.join(F.broadcast(wide[0].unionAll(wide[1])), "doc_id")  # at most 2 * SPARE * rows ids
    some = [both.where(F.col("label") == k).orderBy(order, "doc_id", "text").limit(rows).select("text", "label") for k in (0, 1)]
    table = some[0].unionAll(some[1]).toArrow()
    raw, off = buffers(table.column("text"))
    got = table.column("label").to_numpy().astype(np.int64)
    all_0, all_1 = (known.agg(*[F.count_if(F.col("label") == k) for k in (0, 1)])).first()
    odds = lambda one, none: np.log((one + 0.5) / (none + 0.5))
    return raw, off, got, float(odds(all_1, all_0) - odds(got.sum(), len(got) - got.sum()))
