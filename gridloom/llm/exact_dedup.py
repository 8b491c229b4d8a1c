"""Exact dedup over a minimal perfect hash of historical digests.

Distinct digests of the historical texts are dealt over shards; each shard gets a minimal perfect
hash (levels of bit arrays, a key sits at the first level where it meets no other key; its slot is
the number of set bits before it). A slot holds the full digest, the winner's id and how many rows
the history has of it. Texts are looked up in memory-mapped shards where they stand: no text and no
hot group is shuffled. A lookup counts only if all 32 bytes of the slot's digest agree; texts that
are no members are grouped separately.

Defined results: null text equals empty text; rows that repeat a doc_id are separate rows; an empty
table gives an empty result; extra columns are ignored. Of equal texts the largest doc_id stays; if
several equal rows share that doc_id they all count as kept. A null doc_id never wins over a number.
"""

from __future__ import annotations

import hashlib
import io
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.llm.common import SharedFiles, batch, id_and_text, materialize, run_tasks, shuffle_partitions, workspace
from gridloom.llm.textkernel import U, mix

GAMMA = 1.6
MAX_LEVELS = 40


class MinimalPerfectHash:
    """Maps each of n distinct digests to its own number in 0..n-1; vectorised build and lookup."""

    def __init__(self, words: np.ndarray, ranks: np.ndarray, levels: np.ndarray):
        self.words, self.ranks, self.levels = words, ranks, levels

    @staticmethod
    def _place(keys: np.ndarray, level: int, size: int) -> np.ndarray:
        return (mix(keys[:, 0] + U(level * 0x9E3779B97F4A7C15 % 2**64)) ^ keys[:, 1]) % U(size)

    @classmethod
    def build(cls, keys: np.ndarray) -> MinimalPerfectHash:
        """keys: (n, 2) 64-bit halves of distinct digests."""
        rest, words, levels, start = keys, [], [], 0
        for level in range(MAX_LEVELS):
            if not len(rest):
                break
            size = 64 * max(1, math.ceil(GAMMA * len(rest) / 64))
            at = cls._place(rest, level, size)
            alone = np.bincount(at.astype(np.int64), minlength=size) == 1
            words.append(np.packbits(alone, bitorder="little").view(np.uint64))
            levels.append((start, size))
            start += size
            rest = rest[~alone[at.astype(np.int64)]]
        if len(rest):
            raise ValueError("keys are not distinct")
        bits = np.concatenate(words) if words else np.zeros(0, np.uint64)
        ranks = np.concatenate([[0], np.cumsum(np.bitwise_count(bits), dtype=np.int64)])
        return cls(bits, ranks, np.array(levels, dtype=np.int64).reshape(-1, 2))

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key, -1 where no level has a bit for it; non-members may get any slot."""
        out = np.full(len(keys), -1, dtype=np.int64)
        open_ = np.arange(len(keys))
        for level, (start, size) in enumerate(self.levels):
            if not len(open_):
                break
            at = self._place(keys[open_], level, int(size)).astype(np.int64) + start
            word, bit = self.words[at >> 6], U(1) << (at & 63).astype(U)
            hit = (word & bit) != 0
            below = np.bitwise_count(word[hit] & (bit[hit] - U(1)))
            out[open_[hit]] = self.ranks[at[hit] >> 6] + below
            open_ = open_[~hit]
        return out


def _pack(**arrays: np.ndarray) -> bytes:
    out = io.BytesIO()
    names = sorted(arrays)
    head = "\n".join(f"{k} {arrays[k].dtype.str} {','.join(map(str, arrays[k].shape))}" for k in names).encode()
    out.write(np.array([len(head)], dtype=np.int64).tobytes() + head)
    for k in names:
        out.write(b"\0" * (-out.tell() % 64))
        out.write(np.ascontiguousarray(arrays[k]).tobytes())
    return out.getvalue()


def _unpack(raw: np.ndarray) -> dict[str, np.ndarray]:
    size = int(raw[:8].view(np.int64)[0])
    out, at = {}, 8 + size
    for line in raw[8 : 8 + size].tobytes().decode().split("\n"):
        name, kind, shape = line.split(" ")
        shape = tuple(map(int, shape.split(",")))
        at += -at % 64
        n = np.dtype(kind).itemsize * math.prod(shape)
        out[name] = raw[at : at + n].view(kind).reshape(shape) if n else np.zeros(shape, kind)
        at += n
    return out


def _digest_matrix(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint8).reshape(-1, 32)


def _halves(digests: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(digests[:, 8:24]).view(np.uint64).reshape(-1, 2)


def text_digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and the SHA-256 of each text, lower-cased in A-Z only."""
    schema = pa.schema([("doc_id", pa.int64()), ("digest", pa.binary())])

    def run(batches):
        for b in batches:
            texts = b.column(1).cast(pa.large_binary())
            yield batch(schema, doc_id=b.column(0), digest=[hashlib.sha256(t.as_buffer().to_pybytes().lower()).digest() for t in texts])

    return id_and_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, digest binary")


class DigestIndex:
    """Minimal perfect hash over the distinct digests of a history, in shards of a shared folder."""

    def __init__(self, uri: str, shards: int):
        self.uri, self.shards = uri, shards

    @classmethod
    def build(cls, spark: SparkSession, groups: DataFrame, shards: int | None = None) -> DigestIndex:
        """groups: digest, winner, n with distinct digests. About one shard for a shuffle partition."""
        shards = shards or shuffle_partitions(spark)
        uri = workspace(spark, "digest-index")
        schema = pa.schema([("shard", pa.int32()), ("keys", pa.int64())])

        def run(batches):
            kept: dict[int, list] = {}
            for b in batches:
                digests, winner, n = _digest_matrix(b.column(0)), b.column(1).fill_null(-(2**63)).to_numpy(), b.column(2).to_numpy()
                shard = _shard_of(digests, shards)
                for s in np.unique(shard):
                    at = shard == s
                    kept.setdefault(int(s), []).append((digests[at], winner[at], n[at]))
            files = SharedFiles(uri)
            for s, parts in kept.items():
                digests, winner, n = (np.concatenate(x) for x in zip(*parts, strict=True))
                mph = MinimalPerfectHash.build(_halves(digests))
                order = np.empty(len(digests), dtype=np.int64)
                order[mph.slots(_halves(digests))] = np.arange(len(digests))
                files.put(f"shard-{s}", _pack(words=mph.words, ranks=mph.ranks, levels=mph.levels, digests=digests[order], winner=winner[order], n=n[order]))
            yield batch(schema, shard=list(kept), keys=[sum(len(p[0]) for p in v) for v in kept.values()])

        # the shard's number as workers compute it: the digest's last eight bytes modulo the shards
        shard = F.expr(f"cast(cast(conv(hex(substring(digest, 25, 8)), 16, 10) AS decimal(20, 0)) % {shards} AS int)")
        dealt = groups.select("digest", "winner", "n").repartition(shards, shard)
        run_tasks(dealt.mapInArrow(run, "shard int, keys long"))
        return cls(uri, shards)

    def lookup(self, digests: DataFrame) -> DataFrame:
        """Adds member, winner and n; members are those whose slot holds the same 32 bytes."""
        uri, shards = self.uri, self.shards
        schema = pa.schema([("doc_id", pa.int64()), ("digest", pa.binary()), ("member", pa.bool_()), ("winner", pa.int64()), ("n", pa.int64())])

        def run(batches):
            reader = ShardReader(uri, shards)
            for b in batches:
                member, winner, n = reader.find(_digest_matrix(b.column(1)))
                yield batch(schema, doc_id=b.column(0), digest=b.column(1), member=member, winner=winner, n=n)

        return digests.select("doc_id", "digest").mapInArrow(run, "doc_id long, digest binary, member boolean, winner long, n long")


def _shard_of(digests: np.ndarray, shards: int) -> np.ndarray:
    return (np.ascontiguousarray(digests[:, 24:32]).view(">u8").ravel().astype(U) % U(shards)).astype(np.int64)


class ShardReader:
    """Worker side: byte-checked lookups in the memory-mapped shards."""

    def __init__(self, uri: str, shards: int):
        self.files, self.shards, self.maps = SharedFiles(uri), shards, {}

    def _shard(self, s: int):
        if s not in self.maps:
            try:
                self.maps[s] = _unpack(self.files.map(f"shard-{s}"))
            except FileNotFoundError:
                self.maps[s] = None
        return self.maps[s]

    def find(self, digests: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(member, winner, n) of each digest."""
        shard = _shard_of(digests, self.shards)
        member, winner, n = np.zeros(len(shard), bool), np.zeros(len(shard), np.int64), np.zeros(len(shard), np.int64)
        order = np.argsort(shard, kind="stable")
        for at in np.split(order, np.flatnonzero(np.diff(shard[order])) + 1) if len(order) else []:
            if (x := self._shard(int(shard[at[0]]))) is None:
                continue
            slot = MinimalPerfectHash(x["words"], x["ranks"], x["levels"]).slots(_halves(digests[at]))
            ok = slot >= 0
            ok[ok] = (x["digests"][slot[ok]] == digests[at[ok]]).all(axis=1)
            member[at], winner[at[ok]], n[at[ok]] = ok, x["winner"][slot[ok]], x["n"][slot[ok]]
        return member, winner, n


def digest_groups(digests: DataFrame) -> DataFrame:
    """One row for each digest; partial sums meet before the shuffle, so a hot text is no hot task."""
    return digests.groupBy("digest").agg(F.max("doc_id").alias("winner"), F.count(F.lit(1)).alias("n"))


def exact_dedup(docs: DataFrame, history: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 and member for every row of ``docs``.

    Without ``history`` the table is its own history: the row of a group with the largest id stays.
    With it, texts that the history holds are repeats of the history's winner (kept false, the
    group's size counts history and new rows), and the others are grouped among themselves.
    """
    spark = docs.sparkSession
    digests = materialize(text_digests(docs, id_col, text_col), workspace(spark, "digests") + "/d")
    old = digests if history is None else text_digests(history, id_col, text_col)
    found = DigestIndex.build(spark, digest_groups(old)).lookup(digests)
    winner = F.when(F.col("winner") != F.lit(-(2**63)), F.col("winner"))
    if history is None:
        members = found.where("member").withColumn("winner", winner)
        kept = F.col("doc_id").eqNullSafe(F.col("winner"))
    else:
        repeats = materialize(found.where("member").groupBy("digest").agg(F.count(F.lit(1)).alias("more")), workspace(spark, "repeats") + "/r")
        members = found.where("member").withColumn("winner", winner).join(repeats, "digest").withColumn("n", F.col("n") + F.col("more")).drop("more")
        kept = F.lit(False)
    members = members.withColumn("kept", kept)
    strangers = found.where("NOT member").select("doc_id", "digest", "member")
    strangers = strangers.join(digest_groups(strangers), "digest").withColumn("kept", F.col("doc_id").eqNullSafe(F.col("winner")))
    rows = members.unionByName(strangers.select(members.columns))
    return rows.select(
        "doc_id", F.col("winner").alias("keep_id"), F.col("n").alias("group_size"), "kept",
        F.lower(F.hex("digest")).alias("text_sha256"), "member",
    )


def drop_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each group of equal texts, that with the largest id; all columns kept.

    The texts are digested again where they stand and looked up in the index: nothing but digests
    is shuffled. Rows equal in id and text are all kept.
    """
    spark = docs.sparkSession
    digests = materialize(text_digests(docs, id_col, text_col), workspace(spark, "digests") + "/d")
    index = DigestIndex.build(spark, digest_groups(digests))
    uri, shards, ids, texts = index.uri, index.shards, docs.columns.index(id_col), docs.columns.index(text_col)
    least = -(2**63)

    def run(batches):
        reader = ShardReader(uri, shards)
        for b in batches:
            raw = b.column(texts).fill_null("").cast(pa.large_binary())
            digests = np.frombuffer(b"".join(hashlib.sha256(t.as_buffer().to_pybytes().lower()).digest() for t in raw), np.uint8).reshape(-1, 32)
            member, winner, _ = reader.find(digests)
            own = b.column(ids).cast(pa.int64()).fill_null(least).to_numpy(zero_copy_only=False)
            yield b.filter(pa.array(member & (winner == own)))

    return docs.mapInArrow(run, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return exact_dedup(docs).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


ORACLE = """
WITH t AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS norm FROM documents
)
SELECT doc_id, max(doc_id) OVER (PARTITION BY norm) AS keep_id, count(*) OVER (PARTITION BY norm) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY norm) AS kept, sha256(norm) AS text_sha256
FROM t
"""
