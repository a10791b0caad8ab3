"""Contigs cut into chunks, so that one contig is many rows and no task holds all of it."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import ship

#: Symbols of a chunk, and how many of the next ones it also holds.
CORE, HALO = 4096, 1024
CHUNKS = "ref_id long, chunk_no int, start int, seq string, len int"


def cut(ref: DataFrame, core: int = CORE, halo: int = HALO) -> DataFrame:
    """(ref_id, chunk_no, start, seq, len): pieces of ``core`` symbols and ``halo`` more."""

    def run(batches):
        for batch in batches:
            out: list[list] = [[], [], [], [], []]
            for ref_id, seq in zip(batch.column(0).to_pylist(), batch.column(1)):
                seq = seq.as_py() or ""
                for no, start in enumerate(range(0, len(seq), core)):
                    for column, value in zip(out, (ref_id, no, start, seq[start : start + core + halo], len(seq))):
                        column.append(value)
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.int32()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, kinds)], [f.split()[0] for f in CHUNKS.split(", ")])

    ship(ref.sparkSession)
    return ref.select(F.col("ref_id").cast("long"), "seq").mapInArrow(run, CHUNKS)
