"""Hash arrays counted over the whole corpus, dealt by hash range, kept sorted in shared files.

Tasks turn their rows into sorted arrays of 64-bit hashes, cut them at the borders of equal hash
ranges and send each cut as one binary value; a range's cuts meet in one task, which merges them and
writes a sorted file. Ranges are uniform because hashes are: no key of the data is a shuffle key, so
no frequent word, line or group of copies makes a hot task. Workers map the files into memory and
look sorted needles up range by range.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from gridloom.llm.common import SharedFiles, batch, release_memory, run_tasks, workspace
from gridloom.llm.textkernel import U

#: Hashes that a task gathers before it sends its cuts.
FLUSH = 1 << 21


def range_bits(df: DataFrame) -> int:
    """log2 of the number of ranges: about two for each shuffle or scan partition, 64 at least."""
    n = max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), df.rdd.getNumPartitions())
    return max(6, (2 * n - 1).bit_length())


def cuts(sorted_hashes: np.ndarray, bits: int):
    """(range, from, to) of the non-empty ranges of a sorted array."""
    edges = np.searchsorted(sorted_hashes, (np.arange(1, 1 << bits, dtype=U) << U(64 - bits)))
    edges = np.concatenate([[0], edges, [len(sorted_hashes)]])
    for r in np.flatnonzero(edges[1:] > edges[:-1]).tolist():
        yield r, int(edges[r]), int(edges[r + 1])


def pack40(values: np.ndarray, bits: int) -> bytes:
    """The 40 bits after the range's bits: five bytes each."""
    low = (values << U(bits)) >> U(24)
    return np.ascontiguousarray(low.view(np.uint8).reshape(-1, 8)[:, :5]).tobytes()


def unpack40(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, dtype=np.uint8).reshape(-1, 5)
    out = np.zeros((len(raw), 8), dtype=np.uint8)
    out[:, :5] = raw
    return out.view(U).ravel()


CUT_SCHEMA = pa.schema([("part", pa.int32()), ("data", pa.binary())])
CUT_DDL = "part int, data binary"


class SharedHashes:
    """The hashes that occur in at least two documents, with their document counts.

    A hash is told apart by its range and 40 further bits: a chance agreement only makes a rare hash
    look like a shared one, which costs work but never changes a verified result.
    """

    def __init__(self, uri: str, bits: int):
        self.uri, self.bits = uri, bits

    @classmethod
    def build(cls, docs: DataFrame, per_batch, name: str) -> SharedHashes:
        """``per_batch``: from a record batch, arrays of hashes that are distinct within a document."""
        bits, uri = range_bits(docs), workspace(docs.sparkSession, name)

        def send(batches):
            held, size = [], 0

            def flush():
                values = np.sort(np.concatenate(held))
                out = [(r, pack40(values[lo:hi], bits)) for r, lo, hi in cuts(values, bits)]
                held.clear()
                return batch(CUT_SCHEMA, part=[r for r, _ in out], data=[d for _, d in out])

            for b in batches:
                for values in per_batch(b):
                    held.append(values)
                    size += len(values)
                    if size >= FLUSH:
                        yield flush()
                        size = 0
            if size:
                yield flush()
            release_memory()

        schema = pa.schema([("part", pa.int32()), ("shared", pa.int64())])

        def merge(batches):
            held: dict[int, list] = {}
            for b in batches:
                for r, d in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                    held.setdefault(r, []).append(unpack40(d.as_buffer()))
            files, done = SharedFiles(uri), []
            for r, parts in held.items():
                values = np.sort(np.concatenate(parts))
                parts.clear()
                first = np.flatnonzero(np.append(True, values[1:] != values[:-1]))
                counts = np.diff(np.append(first, len(values)))
                many = counts > 1
                keys, counts = values[first[many]], counts[many]
                files.put(f"range-{r}", keys.tobytes() + np.minimum(counts, 0xFFFFFFFF).astype(np.uint32).tobytes())
                done.append((r, len(keys)))
            yield batch(schema, part=[r for r, _ in done], shared=[n for _, n in done])
            release_memory()

        sent = docs.mapInArrow(send, CUT_DDL).repartition(1 << max(0, bits - 1), "part")
        run_tasks(sent.mapInArrow(merge, "part int, shared long"))
        return cls(uri, bits)

    def reader(self) -> HashReader:
        return HashReader(self.uri, self.bits)


class HashReader:
    """Worker side: document counts of hashes (1 for those that are not shared)."""

    def __init__(self, uri: str, bits: int):
        self.files, self.bits, self.maps = SharedFiles(uri), bits, {}

    def _range(self, r: int):
        if r not in self.maps:
            try:
                raw = self.files.map(f"range-{r}")
                n = len(raw) // 12
                self.maps[r] = raw[: 8 * n].view(U), raw[8 * n :].view(np.uint32)
            except FileNotFoundError:
                self.maps[r] = np.zeros(0, U), np.zeros(0, np.uint32)
        return self.maps[r]

    def counts(self, hashes: np.ndarray) -> np.ndarray:
        order = np.argsort(hashes)
        values = hashes[order]
        found = np.ones(len(hashes), dtype=np.int64)
        for r, lo, hi in cuts(values, self.bits):
            keys, counts = self._range(r)
            if not len(keys):
                continue
            low = (values[lo:hi] << U(self.bits)) >> U(24)
            at = np.minimum(np.searchsorted(keys, low), len(keys) - 1)
            hit = keys[at] == low
            found[lo:hi][hit] = counts[at[hit]]
        out = np.empty_like(found)
        out[order] = found
        return out
