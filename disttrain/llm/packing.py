"""Cost-balanced packing of token ids into sequences of a fixed length.

A document's cost is linear in its tokens plus quadratic in the length of each piece
(attention).  A task encodes its documents one after another and packs them in windows of a
bounded number of tokens: whole sequences are cut from long documents first, then the
remainders, longest first, go to the sequence of lowest cost that has room, and are cut only
where it has less room than they need.  A window pads less than one sequence.  No row is
shuffled, and a task holds one window and one batch, however long its part of the table is.

Defined cases: a null or empty text is the end id alone; repeated rows are packed each; a document
longer than a window is a window of its own.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrow_text import parts_of, release
from .tokenizing import WordTokenizer


def assign(lengths: list[int], room: int, linear: float = 1.0, quadratic: float = 1 / 1024) -> list[tuple[int, int, int, int, int]]:
    """Pieces ``(document, start, length, sequence, offset)`` of documents of the given lengths."""
    out, sequences, rest = [], 0, []
    for i, n in enumerate(lengths):
        for start in range(0, n - n % room, room):
            out.append((i, start, room, sequences, 0))
            sequences += 1
        if n % room:
            rest.append((-(n % room), i))
    rest.sort()
    open_sequences = -(-sum(-n for n, _ in rest) // room)
    heap = [(0.0, sequences + k, 0) for k in range(open_sequences)]
    for n, i in rest:
        left, start = -n, lengths[i] + n
        while left:
            cost, sequence, used = heapq.heappop(heap)
            take = min(left, room - used)
            out.append((i, start, take, sequence, used))
            start, left, used = start + take, left - take, used + take
            if used < room:
                heapq.heappush(heap, (cost + linear * take + quadratic * take * take, sequence, used))
    return out


@dataclass(frozen=True)
class Packer:
    """Tokenizer file, sequence length, the id that ends a document, and tokens of a window."""

    tokenizer: WordTokenizer
    room: int = 4096
    end_id: int = 2
    window: int = 1 << 21
    linear: float = 1.0
    quadratic: float = 1 / 1024
    with_ids: bool = False
    rows: int = 1024

    @property
    def schema(self) -> str:
        return "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", ids binary" * self.with_ids

    def pack(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Pieces of one task's documents.  Sequence ids carry the task's partition, so they are unique over the table."""
        from pyspark import TaskContext

        first = TaskContext.get().partitionId() << 36
        docs, ids, held, end = [], [], 0, np.uint32(self.end_id)
        for batch in (part for whole in batches for part in parts_of(whole)):
            for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                own = np.append(np.frombuffer(self.tokenizer.ids(text.as_py()), "<u4"), end)
                if docs and held + len(own) > self.window:
                    made = self._window(docs, ids, first)
                    first = yield from made
                    docs, ids, held = [], [], 0
                docs.append(doc), ids.append(own)
                held += len(own)
        if docs:
            yield from self._window(docs, ids, first)
        release()

    def _window(self, docs: list, ids: list[np.ndarray], first: int):
        """Batches of one window's pieces; gives the next free sequence id."""
        pieces = assign([len(x) for x in ids], self.room, self.linear, self.quadratic)
        kind = pa.int64()
        for i in range(0, len(pieces), self.rows):
            part = pieces[i : i + self.rows]
            cut = [ids[d][s : s + n].tobytes() for d, s, n, _, _ in part]
            columns = [[docs[p[0]] for p in part], [p[1] for p in part], [p[2] for p in part], [zlib.crc32(b) for b in cut], [len(ids[p[0]]) for p in part], [first + p[3] for p in part], [p[4] for p in part]]
            names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
            yield pa.RecordBatch.from_arrays([*(pa.array(c, kind) for c in columns), *([pa.array(cut, pa.binary())] if self.with_ids else [])], names + ["ids"] * self.with_ids)
        return first + max(p[3] for p in pieces) + 1

    def run(self, docs: DataFrame) -> DataFrame:
        """One row a piece; ``ids`` too, as little-endian 32-bit integers, where asked for."""
        narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        return narrow.mapInArrow(self.pack, self.schema)
