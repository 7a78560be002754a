"""Quality classifier: a byte-level convolutional network over overlapping chunks that cover the whole text.

Chunks are max-pooled one by one, and a text's probability comes from the mean of its chunks' log-odds. Null and empty
texts are one chunk of padding and get its score; texts of any length are read whole; repeated rows get equal scores,
and a repeated id is learned from once; other columns never enter a score and are kept as they are. Without any label the
score is 0.5. An empty table gives an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.llm import learned
from lexassoc.llm.byte_cnn import ByteCnn, windows
from lexassoc.llm.common import fresh, slices, utf8

#: The bound of the training sample: rows of each label, and chunks of each row.
ROWS_A_LABEL, CHUNKS_A_ROW = 3000, 8
FILTERS = ((6, 48),)
KEEP_FROM = 0.3


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "quality", text_col: str = "text", id_col: str = "doc_id") -> ByteCnn:
    chosen = learned.sample(labels.select(F.col(id_col).cast("long").alias("id"), F.col(label_col).cast("int").alias("label")).filter("label in (0, 1)"), ROWS_A_LABEL)
    wins, label = learned.training_windows(docs, chosen, CHUNKS_A_ROW, text_col, id_col)
    model = ByteCnn(2, FILTERS)
    if not len(wins):
        model.p["out"][:] = 0
        return model
    return model.fit(wins, label.astype(np.int64))


def scores(model: ByteCnn, data: np.ndarray, ends: np.ndarray) -> np.ndarray:
    wins, of = windows(data, ends)
    z = model.logits(wins)
    margin = np.bincount(of, z[:, 1] - z[:, 0], minlength=len(ends) - 1) / np.bincount(of, minlength=len(ends) - 1)
    return np.round(1 / (1 + np.exp(-np.clip(margin, -60, 60))), 6)


def with_scores(df: DataFrame, model: ByteCnn, text_col: str = "text", out: str = "score") -> DataFrame:
    """df's rows and columns, and each text's probability of label 1; a column named like `out` is replaced."""
    df = df.drop(out).withColumn(out, F.lit(0.0))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text_col):
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(scores(model, *utf8(batch, text_col)))], schema=batch.schema.set(batch.num_columns - 1, pa.field(out, pa.float64())))

    return df.mapInArrow(rows, df.schema)


def keep_good(docs: DataFrame, model: ByteCnn, text_col: str = "text") -> DataFrame:
    """The rows whose score is at least KEEP_FROM."""
    score = fresh(docs.columns, "_quality")
    return with_scores(docs, model, text_col, score).filter(F.col(score) >= KEEP_FROM).drop(score)
