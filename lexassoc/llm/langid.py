"""Language identification: a byte convolutional network with filters of three widths over fixed-length windows.

A text's probabilities are the mean of its windows'. A null text, or one without a letter, is `und` with score 0, as is
every text where nothing was learned. Texts of any length are read whole. Repeated rows give equal rows, and a repeated
id is learned from once; other columns never enter a prediction and are kept as they are. An empty table gives an empty
one and nothing to learn.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexassoc.llm import learned
from lexassoc.llm.byte_cnn import ByteCnn, softmax, windows
from lexassoc.llm.common import fresh, slices, utf8

#: The bound of the training sample: rows of each language, and windows of each row.
ROWS_A_LANGUAGE, WINDOWS_A_ROW = 2500, 4
FILTERS = ((3, 16), (4, 16), (6, 16))
UNKNOWN = "und"
#: keep_known keeps texts whose best language is at least this probable: as probable as all others together.
KEEP_FROM = 0.5


def fit(docs: DataFrame, lang_col: str = "lang", text_col: str = "text", id_col: str = "doc_id") -> tuple[ByteCnn | None, list[str]]:
    known = docs.filter(F.col(text_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(lang_col).cast("string").alias("label"))
    wins, label = learned.training_windows(docs, learned.sample(known, ROWS_A_LANGUAGE), WINDOWS_A_ROW, text_col, id_col)
    names = sorted(set(label.tolist()))
    if not names:
        return None, []
    return ByteCnn(len(names), FILTERS).fit(wins, np.searchsorted(names, label)), names


def predicted(model: ByteCnn | None, names: list[str], batch: pa.RecordBatch, text_col: str) -> tuple[list[str], np.ndarray]:
    texts = batch.column(text_col).to_pylist()
    letters = np.array([bool(t) and any(map(str.isalpha, t)) for t in texts], bool)
    if model is None:
        return [UNKNOWN] * len(texts), np.zeros(len(texts))
    wins, of = windows(*utf8(batch, text_col))
    p = softmax(model.logits(wins))
    mean = np.stack([np.bincount(of, p[:, k], minlength=len(texts)) for k in range(len(names))], 1) / np.bincount(of, minlength=len(texts))[:, None]
    best = mean.argmax(1)
    score = np.where(letters, np.round(np.clip(mean.max(1), 0, 1), 6), 0)
    return [names[k] if ok else UNKNOWN for k, ok in zip(best.tolist(), letters.tolist(), strict=True)], score


def with_language(df: DataFrame, model: ByteCnn | None, names: list[str], text_col: str = "text", lang_out: str = "lang_pred", score_out: str = "score") -> DataFrame:
    """df's rows and columns with the predicted language and its probability; columns named like those are replaced."""
    df = df.drop(lang_out, score_out).withColumns({lang_out: F.lit(""), score_out: F.lit(0.0)})

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text_col):
            lang, score = predicted(model, names, batch, text_col)
            arrays = [*batch.columns[:-2], pa.array(lang, pa.string()), pa.array(score)]
            yield pa.RecordBatch.from_arrays(arrays, batch.schema.names)

    return df.mapInArrow(rows, df.schema)


def keep_known(docs: DataFrame, model: ByteCnn | None, names: list[str], text_col: str = "text") -> DataFrame:
    """The rows whose text has a letter and one learned language with a score of KEEP_FROM at least.

    Where nothing was learned no language can be told from another, and all rows with a letter stay.
    """
    if model is None:
        return docs.filter(F.col(text_col).cast("string").rlike(r"\p{L}"))
    lang, score = fresh(docs.columns, "_lang"), fresh(docs.columns, "_lang_score")
    seen = with_language(docs, model, names, text_col, lang, score)
    return seen.filter((F.col(lang) != UNKNOWN) & (F.col(score) >= KEEP_FROM)).drop(lang, score)
