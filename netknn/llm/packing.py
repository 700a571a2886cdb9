"""Packing of tokenised documents by concatenate and cut.

The documents' ids, each ended by one id, are laid end to end and cut into windows of
fixed length.  Pass one tokenises every document once and writes ids with the number
of the task's partition to the shared checkpoint folder; the ids of a partition add up to one total,
and prefix sums over these totals (one number for each partition) give the global offset at which the
partition begins.  Pass two reads the partitions as written, keeps a running sum, and
emits one boundary record for each piece of a document that a window cuts out.  Nothing is shuffled but the totals.

Defined results: a null text counts as empty, so its document is the end id alone; repeated rows are
documents of their own; only the last sequence can be shorter than the window.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netknn.llm.bpe import encoder, ids_crc32
from netknn.llm.carry import travelling
from netknn.plans.session import bound_batches, cut


def tokenise(docs: DataFrame, path: str, *, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, part, n, ids): ids as little-endian bytes, two to an id where the vocabulary allows it."""
    bound_batches(docs.sparkSession)
    doc, way, _ = travelling(docs, id_col)

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc = encoder(path, "library")
        width = _width(len(enc.vocabulary.pieces))
        part = TaskContext.get().partitionId()
        end = np.array([end_id], dtype=width).tobytes()
        for batch in batches:
            packed = [enc.encode(t).astype(width).tobytes() + end for t in batch["text"]]
            size = np.dtype(width).itemsize
            yield pd.DataFrame({"id": batch["id"], "part": part, "n": [len(p) // size for p in packed], "ids": packed})

    return docs.select(doc.alias("id"), docs[text_col].alias("text")).mapInPandas(run, f"id {way}, part int, n long, ids binary")


def _width(vocabulary: int) -> str:
    return "<u2" if vocabulary <= 1 << 16 else "<u4"


def pack_documents(
    docs: DataFrame,
    path: str,
    *,
    window: int = 1024,
    end_id: int = 0,
    id_col: str = "doc_id",
    text_col: str = "text",
    with_ids: bool = False,
) -> DataFrame:
    """One row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids, if asked)."""
    _, way, kind = travelling(docs, id_col)
    tokens = cut(tokenise(docs, path, end_id=end_id, id_col=id_col, text_col=text_col))
    # One total for each partition: as many numbers as tasks, however many rows.
    totals = {r["part"]: r["n"] for r in tokens.groupBy("part").agg(F.sum("n").alias("n")).collect()}
    bases, at = {}, 0
    for part in sorted(totals):
        bases[part] = at
        at += totals[part]
    base = docs.sparkSession.sparkContext.broadcast(bases)

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        at = None
        for batch in batches:
            rows = []
            for doc, part, n, raw in zip(batch["id"], batch["part"], batch["n"], batch["ids"], strict=True):
                if at is None or part != now:
                    at, now = base.value[part], part
                ids = np.frombuffer(raw, dtype=f"<u{len(raw) // n}")
                first = 0
                while first < len(ids):
                    sequence, offset = divmod(at + first, window)
                    size = min(len(ids) - first, window - offset)
                    piece = ids[first : first + size]
                    rows.append((doc, first, size, ids_crc32(piece), len(ids), sequence, offset, *([piece.tolist()] if with_ids else [])))
                    first += size
                at += len(ids)
            yield pd.DataFrame(rows, columns=names)

    schema = f"id {way}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    schema += ", ids array<int>" * with_ids
    names = [x.split()[0] for x in schema.split(", ")]
    out = tokens.select("id", "part", "n", "ids").mapInPandas(run, schema)
    return out.withColumn("id", out["id"].cast(kind)).withColumnRenamed("id", id_col)


def padding_share(pieces: DataFrame, window: int = 1024) -> DataFrame:
    """One row: sequences, tokens, and the share of places that padding would fill."""
    whole = pieces.agg(F.countDistinct("sequence_id").alias("sequences"), F.coalesce(F.sum("length"), F.lit(0)).alias("tokens"))
    places = F.col("sequences") * window
    return whole.withColumn("padding", F.when(places > 0, (places - F.col("tokens")) / places).otherwise(0.0))
