"""Interpolated modified Kneser-Ney n-gram model of any order over hashed words.

First all words are counted by hash range, and every word gets a number: its place among the sorted hashes,
behind the most frequent words, which have the least numbers, so that cuts compress well.
Counting then goes from the longest grams to single words, one exchange for each length. Tasks sum equal grams
of their tokens in arrays and send them as binary cuts (words as numbers into the cut's sorted dictionary,
columns compressed). The task of a part sums them, keeps the grams as one sorted array and sends on what the shorter
grams get from them: its prefix the count, and whether it was 1, 2 or more; its suffix one more different word
before it. The next exchange adds these up and does the same with the numbers of different words before.

Grams of three words and more are dealt by the words between the first and the last, so that a prefix meets
most of its grams, and a suffix all of them, in one task. Words of a large share (a bounded list) do not gather theirs: if all words between are such, the last one is added, then the first. Grams of two
words are dealt by both, and no word's share of the text decides how much a task gets.

Scoring: workers map the files into memory and look up the sorted hashes of a block of documents.
p(w | context) = max(c - D(c), 0) / c(context) + backoff(context) * p(w | shorter context), with three
discounts for each length from the counts of counts; c is the count for the longest grams and the number of
different words before for shorter ones. Every text is preceded by order - 1 start tokens, which count as words
before. The last step interpolates with the uniform distribution over the V known tokens and one unknown
token. Probabilities sum to one.

Defined results: null text is empty and scores its end token; a null doc_id counts as training (as
crc32 of the empty text); without training text every token has probability 1 / (V + 1) with V = 0; an order
below two is refused. Words are told apart by 64 bits, grams by their part and the bits of their hash that the
number of distinct counts in the part leaves free of 64, 40 or more with up to 2^24 such counts (an unknown
gram is taken for a known one with a chance of the part's grams / 2^40 then).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from gridloom.llm.common import SharedFiles, batch, id_and_text, materialize, release_memory, workspace
from gridloom.llm.hash_index import CUT_DDL, CUT_SCHEMA, cuts, range_bits
from gridloom.llm.textkernel import U, column_words, mix

ORDER = 3
# numbers of tokens that are no words of the vocabulary, those of its words follow
START, END, UNKNOWN, FIRST = (U(k) for k in range(4))
#: Words of grams that a task gathers before it sends them.
FLUSH = 10_000_000
_MIX = U(0x9FB21C651E98DF25)
# fields of a gram that is shorter than the longest: as a context, and the different words before it
TOTAL, ONCE, TWICE, MORE, CONT = range(5)
_STAT = ("n1", "n2", "n3", "n4", "more", "grams", "count")


def _padded(words: np.ndarray, sizes: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All texts with their start and end tokens, the places of the tokens that are scored, each text's first of them."""
    lengths = sizes + order
    ends = np.cumsum(lengths) - 1
    begins = ends - lengths + 1
    padded = np.full(len(words) + order * len(sizes), START)
    real = np.ones(len(padded), dtype=bool)
    for j in range(order - 1):
        real[begins + j] = False
    at = np.flatnonzero(real)
    real[ends] = False
    padded[real], padded[ends] = words, END
    return padded, at, np.cumsum(sizes + 1) - sizes - 1


def _grams(padded: np.ndarray, at: np.ndarray, k: int) -> np.ndarray:
    """The k words that end at each place, a row for each position; places too near the front repeat the first word."""
    return np.stack([padded[np.maximum(at - (k - 1 - j), 0)] for j in range(k)])


def _among(values: np.ndarray, sorted_keys: np.ndarray) -> np.ndarray:
    if not len(sorted_keys):
        return np.zeros(values.shape, dtype=bool)
    return sorted_keys[np.minimum(np.searchsorted(sorted_keys, values), len(sorted_keys) - 1)] == values


def _chain(words) -> np.ndarray:
    found = mix(words[0])
    for w in words[1:]:
        found = mix(found * _MIX + w)
    return found


def _keys(words: np.ndarray, bits: int, hot: np.ndarray) -> np.ndarray:
    """Part number in the top bits, then the low bits of a hash of all words."""
    lead = whole = _chain(words)
    if len(words) > 2:
        inner = words[1:-1]
        lead, crowded = _chain(inner), _among(inner, hot).all(axis=0)
        lead = np.where(crowded, _chain(words[1:]), lead)
        lead = np.where(crowded & _among(words[-1], hot), whole, lead)
    return lead >> U(64 - bits) << U(64 - bits) | whole << U(bits) >> U(bits)


def _sum_equal(words: np.ndarray, fields: np.ndarray, bits: int, hot: np.ndarray):
    """Keys in order, their words and their summed fields."""
    keys = _keys(words, bits, hot)
    order = np.argsort(keys)
    keys = keys[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, np.int64)
    sums = np.stack([np.add.reduceat(f[order], first) for f in fields]) if len(first) else fields[:, :0]
    return keys[first], words[:, order[first]], sums


def _planes(values: np.ndarray) -> bytes:
    return np.ascontiguousarray(values.reshape(-1, 1).view(np.uint8).T).tobytes()


def _from_planes(data: np.ndarray, kind) -> np.ndarray:
    return np.ascontiguousarray(data.reshape(np.dtype(kind).itemsize, -1).T).view(kind).ravel()


def _encode(words: np.ndarray, fields: np.ndarray) -> bytes:
    """Words as numbers into the cut's own dictionary, sorted, stored by byte planes and compressed."""
    known, place = np.unique(words, return_inverse=True)
    place = place.reshape(words.shape)
    known = np.diff(known, prepend=U(0))
    order = np.lexsort(place[::-1])
    place = place[:, order].astype(np.uint32)
    place[0] = np.diff(place[0], prepend=np.uint32(0))
    head = np.array([len(known), *words.shape, len(fields)], dtype=np.int64)
    body = _planes(known) + b"".join(_planes(p) for p in place) + b"".join(_planes(f[order].astype(np.int64)) for f in fields)
    return head.tobytes() + pa.compress(body, codec="zstd", asbytes=True)


def _decode(data) -> tuple[np.ndarray, np.ndarray]:
    n_known, k, n, n_fields = np.frombuffer(data, np.int64, 4).tolist()
    size = 8 * n_known + 4 * k * n + 8 * n_fields * n
    raw = np.frombuffer(pa.decompress(memoryview(data)[32:], decompressed_size=size, codec="zstd"), np.uint8)
    known, at = np.cumsum(_from_planes(raw[: 8 * n_known], U), dtype=U), 8 * n_known
    place = np.stack([_from_planes(raw[at + 4 * n * j : at + 4 * n * (j + 1)], np.uint32) for j in range(k)])
    place[0] = np.cumsum(place[0], dtype=np.uint32)
    at += 4 * k * n
    return known[place], np.stack([_from_planes(raw[at + 8 * n * j : at + 8 * n * (j + 1)], np.int64) for j in range(n_fields)])


def _cut_batch(keys: np.ndarray, words: np.ndarray, fields: np.ndarray, bits: int) -> pa.RecordBatch:
    out = [(r, _encode(words[:, lo:hi], fields[:, lo:hi])) for r, lo, hi in cuts(keys, bits)]
    return batch(CUT_SCHEMA, part=[r for r, _ in out], data=[d for _, d in out])


def _below(words: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What prefixes and suffixes, one word shorter, get from grams with these counts."""
    fields = np.zeros((5, 2 * len(count)), np.int64)
    prefix, suffix = fields[:, : len(count)], fields[:, len(count) :]
    prefix[TOTAL], prefix[ONCE], prefix[TWICE], prefix[MORE], suffix[CONT] = count, count == 1, count == 2, count > 2, 1
    return np.concatenate([words[:-1], words[1:]], axis=1), fields


def _distinct_columns(fields: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct columns, and for each column its number among them."""
    code, span = np.zeros(fields.shape[1], np.int64), 1
    for f in fields:
        width = int(f.max(initial=0)) + 1
        if width > 1 << 12:
            known, f = np.unique(f, return_inverse=True)
            width = len(known)
        if span * width >= 1 << 62:
            known, code = np.unique(code, return_inverse=True)
            span = len(known)
        code, span = code * width + f, span * width
    _, first, place = np.unique(code, return_index=True, return_inverse=True)
    return fields[:, first], place


def _gram_file(keys: np.ndarray, fields: np.ndarray, bits: int) -> bytes:
    """Sorted: bits of the hash below the part's, and in the lowest bits which of the distinct columns of fields a gram has."""
    table, place = _distinct_columns(fields)
    low = max(1, (table.shape[1] - 1).bit_length())
    packed = keys << U(bits) >> U(low) << U(low) | place.astype(U)
    return b"".join(x.tobytes() for x in (np.array([len(packed), low, *table.shape]), packed, np.ascontiguousarray(table)))


def _discounts(n: list[int]) -> tuple[float, float, float]:
    """Three discounts from the numbers of items seen 1, 2, 3 and 4 times; halves where too few are known."""
    n1, n2, n3, n4 = n
    if not n1 or not n2:
        return 0.5, 0.5, 0.5
    y = n1 / (n1 + 2 * n2)
    raw = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3 if n3 else 2.0)
    return tuple(min(max(d, 0.0), float(k)) for k, d in enumerate(raw, 1))


class Vocabulary:
    """All words of the texts: their numbers, their counts and those with a large share of the tokens."""

    #: Words with a share of 2^-FREQUENT or more come first, the most frequent before others.
    FREQUENT = 12

    def __init__(self, uri: str, bits: int, offsets: np.ndarray, words: int, frequent: np.ndarray, n_hot: int):
        """frequent: the places, among all sorted hashes, of the words that come first, in their order."""
        self.uri, self.bits, self.offsets, self.words, self.n_frequent = uri, bits, offsets, words, len(frequent)
        self.rank = np.argsort(frequent)
        self.frequent, self.hot = frequent[self.rank], np.arange(n_hot).astype(U) + FIRST

    @classmethod
    def build(cls, texts: DataFrame, uri: str, bits: int, log_share: int) -> Vocabulary:
        """Hot: a share of 2^-log_share of all words or more, 2^log_share words at most."""
        least = max(log_share, cls.FREQUENT)
        schema = pa.schema([("part", pa.int32()), ("rank", pa.int64()), ("n", pa.int64()), ("total", pa.int64())])

        def send(batches):
            held, size = [], 0

            def flush():
                word, n = (np.concatenate(x) for x in zip(*held, strict=True))
                held.clear()
                order = np.argsort(word)
                word, n = word[order], n[order]
                first = np.flatnonzero(np.append(True, word[1:] != word[:-1]))
                return word[first], np.add.reduceat(n, first)

            def cut():
                word, n = flush()
                return _cut_batch(word, word[None], n[None], bits)

            for b in batches:
                for _, words, _ in column_words(b.column(0)):
                    if len(words):
                        held.append(np.unique(words, return_counts=True))
                        size += len(held[-1][0])
                    if size >= FLUSH // 4:
                        held.append(flush())
                        size = len(held[0][0])
                        if size >= FLUSH // 8:
                            yield cut()
                            size = 0
            if held:
                yield cut()
            release_memory()

        def merge(batches):
            held: dict[int, list] = {}
            for b in batches:
                for r, d in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                    held.setdefault(r, []).append(d.as_buffer().to_pybytes())
            files = SharedFiles(uri)
            for r in list(held):
                words, n = (np.concatenate(x, axis=1) for x in zip(*map(_decode, held.pop(r)), strict=True))
                order = np.argsort(words[0])
                word, n = words[0, order], n[0, order]
                first = np.flatnonzero(np.append(True, word[1:] != word[:-1]))
                word, n = word[first], np.add.reduceat(n, first)
                table, place = _distinct_columns(n[None])
                kind = np.uint16 if table.shape[1] <= 1 << 16 else np.uint32
                files.put(f"vocabulary-{r}", b"".join(x.tobytes() for x in (np.array([len(word), table.shape[1]]), word, np.ascontiguousarray(table), place.astype(kind))))
                total = int(n.sum())
                many = np.flatnonzero(n >= total / (1 << least))
                # first the range itself, then its words that can have the share of the whole
                yield batch(schema, part=[r] * (1 + len(many)), rank=[None, *many.tolist()], n=[len(word), *n[many].tolist()], total=[total] * (1 + len(many)))
            release_memory()

        dealt = texts.mapInArrow(send, CUT_DDL).repartition(1 << max(0, bits - 1), "part")
        found = materialize(dealt.mapInArrow(merge, "part int, rank long, n long, total long"), f"{uri}-ranges")
        sizes = np.zeros(1 << bits, np.int64)
        words = 0
        for r in found.where("rank IS NULL").collect():
            sizes[r["part"]] = r["n"]
            words += r["total"]
        offsets = np.cumsum(sizes) - sizes
        most = found.where(F.expr(f"rank IS NOT NULL AND n >= {words} / {1 << least}")).collect()
        most = sorted((-r["n"], int(offsets[r["part"]]) + r["rank"]) for r in most)
        return cls(uri, bits, offsets, words, np.array([place for _, place in most], np.int64), sum(-n << log_share >= words for n, _ in most))

    def _numbers(self, places: np.ndarray) -> np.ndarray:
        number = places + self.n_frequent
        if self.n_frequent:
            at = np.minimum(np.searchsorted(self.frequent, places), self.n_frequent - 1)
            number = np.where(self.frequent[at] == places, self.rank[at], number)
        return number.astype(U) + FIRST

    def lookup(self, hashes: np.ndarray, files: SharedFiles, held: dict) -> tuple[np.ndarray, np.ndarray]:
        """Number and count of each word."""
        distinct, place = np.unique(hashes, return_inverse=True)
        number, count = np.full(len(distinct), UNKNOWN), np.zeros(len(distinct), np.int64)
        for r, lo, hi in cuts(distinct, self.bits):
            if r not in held:
                try:
                    raw = files.map(f"vocabulary-{r}")
                except FileNotFoundError:
                    held[r] = None
                    continue
                n, m = raw[:16].view(np.int64).tolist()
                at = 16 + 8 * n
                held[r] = raw[16:at].view(U), raw[at : at + 8 * m].view(np.int64), raw[at + 8 * m :].view(np.uint16 if m <= 1 << 16 else np.uint32)
            if (x := held[r]) is None:
                continue
            at = np.minimum(np.searchsorted(x[0], distinct[lo:hi]), len(x[0]) - 1)
            hit = x[0][at] == distinct[lo:hi]
            number[lo:hi] = np.where(hit, self._numbers(at + self.offsets[r]), UNKNOWN)
            count[lo:hi] = np.where(hit, x[1][x[2][at]], 0)
        return number[place], count[place]


class KneserNey:
    def __init__(self, uri: str, order: int, bits: int, vocabulary: Vocabulary, stats: dict):
        self.uri, self.order, self.bits, self.vocabulary, self.hot, self.stats = uri, order, bits, vocabulary, vocabulary.hot, stats

    def level_bits(self, level: int) -> int:
        return self.bits if level > 1 else self.bits - 2

    @classmethod
    def train(cls, docs: DataFrame, order: int = ORDER) -> KneserNey:
        """docs: a text column named ``text``; all of its rows are counted."""
        if order < 2:
            raise ValueError(f"order must be 2 at least, not {order}")
        bits = range_bits(docs)
        texts = docs.select(F.coalesce(F.col("text"), F.lit("")).alias("text"))
        uri = workspace(docs.sparkSession, "ngram-model")
        model = cls(uri, order, bits, Vocabulary.build(texts, uri, bits - 2, min(bits + 1, 16)), {})
        rows = texts.mapInArrow(model._send, CUT_DDL)
        for level in range(order, 0, -1):
            dealt = rows.repartition(1 << max(0, model.level_bits(level) - 1), "part")
            rows = dealt.mapInArrow(model._merge(level), CUT_DDL if level > 1 else "name string, value long")
        found = {r["name"]: int(r["v"]) for r in rows.groupBy("name").agg(F.sum("value").alias("v")).collect()}
        stats = {level: {s: found.get(f"{level}.{s}", 0) for s in _STAT} for level in range(1, order + 1)}
        stats["tokens"], stats["vocabulary"] = stats[order]["count"], stats[1]["grams"]
        return cls(uri, order, bits, model.vocabulary, stats)

    def _send(self, batches):
        held, size, least = [], 0, FLUSH // self.order
        files, ranges = SharedFiles(self.uri), {}

        def flush():
            words = np.concatenate(held, axis=1)
            held.clear()
            return _cut_batch(*_sum_equal(words, np.ones((1, words.shape[1]), np.int64), self.bits, self.hot), self.bits)

        for b in batches:
            for _, words, sizes in column_words(b.column(0)):
                padded, at, _ = _padded(self.vocabulary.lookup(words, files, ranges)[0], sizes, self.order)
                held.append(_grams(padded, at, self.order))
                size += len(at)
                if size >= least:
                    yield flush()
                    size = 0
        if size:
            yield flush()
        release_memory()

    def _merge(self, level: int):
        """Sums the grams of one length, keeps them, and sends what the next shorter ones get, or the statistics."""
        stat_schema = pa.schema([("name", pa.string()), ("value", pa.int64())])

        def run(batches):
            held: dict[int, list] = {}
            for b in batches:
                for r, d in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                    held.setdefault(r, []).append(d.as_buffer().to_pybytes())
            stats = np.zeros((self.order + 1, len(_STAT)), np.int64)
            for d in held.pop(-1, []):  # statistics of longer grams travel under a part number of their own
                stats += np.frombuffer(d, np.int64).reshape(stats.shape)
            files, below, size = SharedFiles(self.uri), [], 0

            def flush():
                words, fields = (np.concatenate(x, axis=1) for x in zip(*below, strict=True))
                below.clear()
                b = self.level_bits(level - 1)
                return _cut_batch(*_sum_equal(words, fields, b, self.hot), b)

            for r in list(held):
                words, fields = (np.concatenate(x, axis=1) for x in zip(*map(_decode, held.pop(r)), strict=True))
                keys, words, fields = _sum_equal(words, fields, self.level_bits(level), self.hot)
                files.put(f"grams{level}-{r}", _gram_file(keys, fields, self.level_bits(level)))
                count = fields[0]
                if level < self.order:
                    seen = fields[CONT] > 0  # the others are contexts only
                    words, count = words[:, seen], fields[CONT, seen]
                kinds = [np.count_nonzero(count == c) for c in (1, 2, 3, 4)]
                stats[level] += [*kinds, len(count) - sum(kinds), len(count), count.sum()]
                if level > 1:
                    below.append(_below(words, count))
                    size += 2 * len(count)
                    if size * level >= FLUSH // 2:
                        yield flush()
                        size = 0
            if below:
                yield flush()
            if level > 1:
                yield batch(CUT_SCHEMA, part=[-1], data=[stats.tobytes()])
            else:
                names = [f"{k}.{s}" for k in range(self.order + 1) for s in _STAT]
                yield batch(stat_schema, name=names, value=stats.ravel().tolist())
            release_memory()

        return run

    def reader(self) -> Reader:
        return Reader(self)

    def score(self, docs: DataFrame) -> DataFrame:
        """doc_id, n_tokens, n_known, base_score, score of every row of (doc_id, text)."""
        model = KneserNey(self.uri, self.order, self.bits, self.vocabulary, self.stats)
        schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

        def run(batches):
            reader = model.reader()
            for b in batches:
                for row, words, sizes in column_words(b.column(1)):
                    known, base, logp, begins = reader.score(words, sizes)
                    add = lambda x: np.add.reduceat(x, begins)
                    yield batch(schema, doc_id=b.column(0).slice(row, len(sizes)), n_tokens=sizes + 1, n_known=add(known.astype(np.int64)), base_score=add(base), score=add(logp))
            release_memory()

        return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text")).mapInArrow(run, "doc_id long, n_tokens long, n_known long, base_score double, score double")


class Reader:
    """Worker side: probabilities from the memory-mapped arrays."""

    def __init__(self, model: KneserNey):
        self.model, self.files = model, SharedFiles(model.uri)
        self.discount = {k: np.array([0.0, *_discounts([model.stats[k][f"n{j}"] for j in (1, 2, 3, 4)])]) for k in range(1, model.order + 1)}
        s = model.stats[1]
        self.low_mass = float((self.discount[1][1:] * [s["n1"], s["n2"], s["n3"] + s["n4"] + s["more"]]).sum())
        self._held: dict[tuple[int, int], tuple | None] = {}
        self._ranges: dict[int, tuple | None] = {}

    def _file(self, level: int, part: int):
        """The packed grams, the bits of the column number and the columns of a part; None if it has no grams."""
        if (level, part) not in self._held:
            try:
                raw = self.files.map(f"grams{level}-{part}")
            except FileNotFoundError:
                self._held[level, part] = None
                return None
            n, low, height, width = raw[:32].view(np.int64).tolist()
            at = 32 + 8 * n
            self._held[level, part] = raw[32:at].view(U), low, raw[at:].view(np.int64).reshape(height, width)
        return self._held[level, part]

    def grams(self, level: int, keys: np.ndarray) -> np.ndarray:
        """The fields (the longest grams have one, their count) of each of the sorted keys, zero for unknown ones."""
        bits = self.model.level_bits(level)
        out = np.zeros((1 if level == self.model.order else 5, len(keys)), np.int64)
        for r, lo, hi in cuts(keys, bits):
            if (x := self._file(level, r)) is None:
                continue
            packed, low, table = x
            want = keys[lo:hi] << U(bits) >> U(low)
            found = packed[np.minimum(np.searchsorted(packed, want << U(low)), len(packed) - 1)]
            hit = found >> U(low) == want
            out[:, lo:hi] = np.where(hit, table[:, np.where(hit, found & U((1 << low) - 1), U(0)).astype(np.int64)], 0)
        return out

    def score(self, words: np.ndarray, sizes: np.ndarray):
        """(known, base log10, model log10) of every token, and where each text begins."""
        m = self.model
        numbers, raw = m.vocabulary.lookup(words, self.files, self._ranges)
        padded, at, begins = _padded(numbers, sizes, m.order)
        c = np.full(len(at), m.stats["tokens"] - m.vocabulary.words)  # the end's count: one for each text
        c[padded[at] != END] = raw
        base = np.log10((c + 1) / (m.stats["tokens"] + m.stats["vocabulary"] + 1))
        everywhere, tables = np.arange(len(padded)), {}
        for level in range(1, m.order):
            keys, place = np.unique(_keys(_grams(padded, everywhere, level), m.level_bits(level), m.hot), return_inverse=True)
            tables[level] = self.grams(level, keys), place
        info, place = tables[1]
        low = np.full(info.shape[1], 1 / (m.stats["vocabulary"] + 1))
        if pairs := m.stats[1]["count"]:
            cont = info[CONT]
            low = np.maximum(cont - self.discount[1][np.minimum(cont, 3)], 0) / pairs + self.low_mass / pairs * low
        p = low[place[at]]
        for level in range(2, m.order + 1):
            d = self.discount[level]
            context, place = tables[level - 1]
            place = place[at - 1]
            mass = (d[1] * context[ONCE] + d[2] * context[TWICE] + d[3] * context[MORE])[place]
            total = context[TOTAL][place]
            if level < m.order:
                count = tables[level][0][CONT][tables[level][1][at]]
            else:
                keys = _keys(_grams(padded, at, level), m.bits, m.hot)
                order, count = np.argsort(keys), np.empty(len(keys), np.int64)
                count[order] = self.grams(level, keys[order])[0]
            safe = np.maximum(total, 1)
            p = np.maximum(count - d[np.minimum(count, 3)], 0) / safe + np.where(total > 0, mass / safe, 1.0) * p
        return c > 0, base, np.log10(p), begins


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = id_and_text(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    remainder = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 7
    model = KneserNey.train(docs.where(remainder != 2), ORDER)
    scored = model.score(docs)
    return scored.select(
        "doc_id", (F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 7 == 2).alias("held_out"), "n_tokens", "n_known",
        F.lit(model.stats["tokens"]).cast("long").alias("train_tokens"), "base_score", "score",
        F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")).alias("perplexity"),
    )
