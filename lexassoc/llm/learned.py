"""Training samples, shared by the classifiers: bounded, chosen by a hash of the id, never from held-out rows."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexassoc.llm.byte_cnn import LENGTH, sampled_windows
from lexassoc.llm.common import slices, utf8

_SPAN = 1 << 30


def held_out(id_col: str) -> Column:
    """Rows kept for tests: those whose id, as text, has a checksum divisible by 5."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def sample(labelled: DataFrame, per_label: int) -> DataFrame:
    """(id, label): of each label about `per_label` ids, and at most twice as many labels' worth in all.

    A repeated id counts once, with its least label. Ids are drawn by a hash threshold, so no label's rows meet in one
    task; should the bound on all bind, it keeps the least hashes, so equal input always gives an equal sample. The
    driver sees one count a label.
    """
    known = labelled.filter("label is not null and id is not null").filter(~held_out("id"))
    own = known.groupBy("id").agg(F.min("label").alias("label"))
    counts = {r["label"]: r["n"] for r in own.groupBy("label").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return own.limit(0)
    share = F.lit(0)
    for label, n in sorted(counts.items()):
        share = F.when(F.col("label") == F.lit(label), F.lit(min(_SPAN, int(_SPAN * per_label / n)))).otherwise(share)
    mark = F.pmod(F.xxhash64("id"), F.lit(_SPAN))
    return own.filter(mark < share).orderBy(mark, "id").limit(2 * per_label * len(counts))


def training_windows(docs: DataFrame, chosen: DataFrame, per_text: int, text_col: str = "text", id_col: str = "doc_id") -> tuple[np.ndarray, np.ndarray]:
    """Windows of the chosen rows (id, label) and their labels, in a fixed order; chosen is bounded, so it is broadcast.

    Of rows that repeat an id one counts, the one whose windows sort first: partial minima leave one row of an id a
    partition, so what reaches the driver is bounded by chosen and per_text, however often an id occurs.
    """

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            wins, of = sampled_windows(*utf8(batch, "text"), per_text)
            ends = np.searchsorted(of, np.arange(batch.num_rows + 1))
            data = np.ascontiguousarray(wins).tobytes()
            held = [data[a * LENGTH : b * LENGTH] for a, b in zip(ends.tolist(), ends[1:].tolist(), strict=False)]
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("label"), pa.array(held, pa.binary())], ["id", "label", "wins"])

    own = docs.select(docs[id_col].cast("long").alias("id"), docs[text_col].cast("string").alias("text"))
    kind = dict(chosen.dtypes)["label"]
    found = own.join(F.broadcast(chosen), "id").select("id", "label", "text").mapInArrow(rows, f"id long, label {kind}, wins binary")
    got = found.groupBy("id").agg(F.min("label").alias("label"), F.min("wins").alias("wins")).toArrow().sort_by("id")
    held = got["wins"].to_pylist()
    wins = np.frombuffer(b"".join(held), np.uint8).reshape(-1, LENGTH)
    label = np.repeat(np.array(got["label"].to_pylist()), [len(x) // LENGTH for x in held]) if held else np.array([])
    return wins, label
