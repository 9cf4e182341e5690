"""Sets of 64-bit hashes in bounded room: a bit for each slot of 2 ** SLOT_BITS, in the shared folder.

A hash of the set is always found; another is found as often as the slots are full, so what must be exact looks again
at the hashes that are found. The set takes 16 MB of a task at most, however many hashes it is made of.
"""

from __future__ import annotations

import uuid

import numpy as np
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sketchpress.llm.store import open_folder, shared_folder

SLOT_BITS = 27


def write_slots(rows: DataFrame, hashed: Column) -> str:
    """Path of the slots of a column of rows, as words of 64 bits; words without a slot that is taken aren't written."""
    slot = hashed.bitwiseAND((1 << SLOT_BITS) - 1)
    words = rows.select(F.shiftright(slot, 6).cast("int").alias("word"), slot.bitwiseAND(63).cast("int").alias("at"))
    path = f"{shared_folder(rows.sparkSession)}/slots-{uuid.uuid4().hex}-{SLOT_BITS}"
    words.groupBy("word").agg(F.expr("bit_or(shiftleft(1L, at))").alias("bits")).write.parquet(path)
    return path


def read_slots(path: str) -> np.ndarray:
    """The words of write_slots; a task reads them once, and holds them no longer than it runs."""
    system, inner = open_folder(path)
    words = np.zeros(1 << (int(path.rsplit("-", 1)[1]) - 6), dtype=np.uint64)
    for file in system.get_file_info(pafs.FileSelector(inner)):
        if file.base_name.startswith("part-"):
            with system.open_input_file(file.path) as data:
                for part in pq.ParquetFile(data).iter_batches(use_threads=False):
                    words[part.column(0).to_numpy()] = part.column(1).to_numpy().view(np.uint64)
    return words


def in_slots(words: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    slot = hashes.view(np.uint64) & np.uint64(64 * len(words) - 1)
    return (words[slot >> np.uint64(6)] >> (slot & np.uint64(63)) & np.uint64(1)).astype(bool)
