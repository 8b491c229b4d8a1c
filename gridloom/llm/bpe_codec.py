"""BPE encoding and decoding by speculation.

Every word that a batch has not met before is cut greedily into longest matches, all words at once
over a byte trie held in arrays. A sequence of sound tokens is the encoding exactly if every two
neighbours fit, so all neighbouring pairs of all words are tested together with array steps. Words
with a pair that does not fit undergo exact merging; the others keep their proposal. Ids are kept as
runs in one array, and a block of texts is put together from the runs of its pieces at once.

Defined results: null and empty texts have no ids and decode to the empty text; special tokens'
strings in a text become their id, as the library does by default; repeated rows each get a row.
"""

from __future__ import annotations

import gc
import hashlib
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from gridloom.llm import bpe
from gridloom.llm.common import batch, id_and_text, release_memory
from gridloom.llm.flat_hash import FlatHash

KEPT_WORDS = 300_000
#: Places whose longest match is looked for at once, and bytes of words that are learned at once.
_PLACES = 1 << 18
_LEARN = 1 << 20
#: Of the words that failed, longer ones are merged one by one with a heap, the others all together.
_HEAP = 200
_ROWS = 512
#: Words still open below which a step over all of them costs more than going on one by one.
_FEW = 64


class Runs:
    """Keys to runs of ids in one array; several keys may have one run."""

    def __init__(self):
        self.clear()

    def clear(self) -> None:
        self.of: dict = {}
        self.ids, self.start, self.size = np.empty(1 << 12, np.int32), np.empty(1 << 10, np.int64), np.empty(1 << 10, np.int64)
        self.n = self.used = 0

    def add(self, ids: np.ndarray, size: np.ndarray) -> int:
        """Appends runs and returns the number of the first."""
        if self.used + len(ids) > len(self.ids):
            self.ids = np.concatenate([self.ids[: self.used], np.empty(self.used + 2 * len(ids), np.int32)])
        if self.n + len(size) > len(self.start):
            self.start, self.size = (np.concatenate([x[: self.n], np.empty(self.n + 2 * len(size), np.int64)]) for x in (self.start, self.size))
        first, end = self.n, self.n + len(size)
        self.ids[self.used : self.used + len(ids)] = ids
        self.size[first:end] = size
        self.start[first:end] = self.used + np.cumsum(size) - size
        self.n, self.used = end, self.used + len(ids)
        return first

    def gather(self, runs: np.ndarray) -> np.ndarray:
        """The ids of these runs, one after the other."""
        size = self.size[runs]
        return self.ids[np.repeat(self.start[runs] - (np.cumsum(size) - size), size) + np.arange(size.sum())]

    def __getitem__(self, key) -> list[int]:
        run = self.of[key]
        return self.ids[self.start[run] : self.start[run] + self.size[run]].tolist()

    def __len__(self) -> int:
        return len(self.of)


def _binary(size: np.ndarray, taken: pa.Array) -> pa.Array:
    """Neighbouring values joined to ``size`` of them each."""
    at = np.frombuffer(taken.buffers()[1], np.int64, len(taken) + 1, 8 * taken.offset)
    cut = np.ascontiguousarray(at[np.append(0, np.cumsum(size))])
    return pa.Array.from_buffers(pa.large_binary(), len(size), [None, pa.py_buffer(cut), taken.buffers()[2]])


class SpeculativeBPE:
    def __init__(self, model: bpe.ByteBPE):
        self.model = model
        self.tables = bpe.as_arrays(model)
        self.pairs = FlatHash(self.tables["pair_keys"], self.tables["pair_new"])
        edges: dict[int, int] = {}
        token_at = [-1]
        for token, word in enumerate(model.token_bytes):
            if not model.sound[token]:
                continue
            node = 0
            for b in word:
                nxt = edges.get(node << 8 | b)
                if nxt is None:
                    nxt = edges[node << 8 | b] = len(token_at)
                    token_at.append(-1)
                node = nxt
            token_at[node] = token
        self.edges = FlatHash(np.array(list(edges), dtype=np.int64), np.array(list(edges.values()), dtype=np.int64))
        self.first = np.array([edges[b] for b in range(256)], dtype=np.int64)
        self.token_at = np.array(token_at, dtype=np.int64)
        self.length = np.array([len(t) for t in model.token_bytes], dtype=np.int64)
        self.vocab_id = np.array(model.vocab_id, dtype=np.int64)
        names = range(max(model.bytes_of_id) + 1)
        self.digits = pa.array([b"%d," % i for i in names], pa.large_binary())
        self.spelling = pa.array([model.bytes_of_id.get(i, b"") for i in names], pa.large_binary())
        self.kept: dict = {}
        self.words = Runs()
        self.stats = {"words": 0, "failed": 0}

    def propose(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Longest-match tokens of all words: (token, word) in order of place. The words fill ``data``.

        The longest match is found at every place at once; a word's tokens are then those that follow
        from its start, so words of any length go the same way.
        """
        best, reach = np.empty(len(data), np.int32), np.empty(len(data), np.int32)
        stop = np.repeat(ends, ends - starts)
        for lo in range(0, len(data), _PLACES):
            hi = min(len(data), lo + _PLACES)
            node = self.first[data[lo:hi]]
            best[lo:hi], reach[lo:hi] = self.token_at[node], 1
            live, depth = np.arange(lo, hi), 1
            while True:
                more = live + depth < stop[live]
                live, node = live[more], node[more]
                node = self.edges.get(node << 8 | data[live + depth])
                live, node = live[node >= 0], node[node >= 0]
                if not len(live):
                    break
                depth += 1
                token = self.token_at[node]
                whole = token >= 0
                best[live[whole]], reach[live[whole]] = token[whole], depth
        at, found = starts[starts < ends], []
        end = ends[starts < ends]
        while len(at) > _FEW:
            found.append(at)
            at = at + reach[at]
            more = at < end
            at, end = at[more], end[more]
        rest = []
        for k, stop_k in zip(at.tolist(), end.tolist(), strict=True):
            while k < stop_k:
                rest.append(k)
                k += int(reach[k])
        place = np.sort(np.concatenate([*found, np.array(rest, np.int64)]))
        return best[place].astype(np.int64), np.searchsorted(ends, place, side="right")

    def fitting(self, first: np.ndarray, second: np.ndarray) -> np.ndarray:
        """``ByteBPE.fits`` for all pairs at once; a pair leaves the arrays when it is decided."""
        left, right = self.tables["left"], self.tables["right"]
        result = np.zeros(len(first), dtype=bool)
        open_ = np.arange(len(first))
        a, b, limit = first.copy(), second.copy(), np.full(len(first), 1 << 60)
        while len(open_):
            new = self.pairs.get(a << 20 | b)
            broken = (new >= 0) & (new < limit)
            # take the later merge apart, on the side of the border; a byte cannot be taken apart
            take_a = a > b
            inner_a, inner_b = right[a], left[b]
            whole_a, whole_b = inner_a == a, inner_b == b
            go_a = take_a & ~whole_a | ~take_a & whole_b & ~whole_a
            go_b = ~take_a & ~whole_b | take_a & whole_a & ~whole_b
            done = ~broken & ~go_a & ~go_b
            result[open_[done]] = True
            limit = np.where(go_a, a, np.where(go_b, b + 1, limit))
            a, b = np.where(go_a, inner_a, a), np.where(go_b, inner_b, b)
            stay = ~broken & ~done
            open_, a, b, limit = open_[stay], a[stay], b[stay], limit[stay]
        return result

    def merge_all(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Exact merging of many words at once: in each round every word makes its earliest merge."""
        none = np.int64(1 << 60)

        def rank(a, b, same):
            new = self.pairs.get(a << 20 | b)
            return np.where((new >= 0) & same, new, none)

        size = ends - starts
        owner = np.repeat(np.arange(len(starts)), size)
        token = data[np.repeat(starts - np.append(0, np.cumsum(size)[:-1]), size) + np.arange(len(owner))].astype(np.int64)
        done_token, done_owner = [], []
        best = np.append(rank(token[:-1], token[1:], owner[:-1] == owner[1:]), none) if len(token) else np.zeros(0, np.int64)
        while len(token):
            begin = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
            least = np.minimum.reduceat(best, begin)
            active = np.repeat(least < none, np.diff(np.append(begin, len(token))))
            if not active.all():
                done_token.append(token[~active])
                done_owner.append(owner[~active])
                token, owner, best, least = token[active], owner[active], best[active], least[least < none]
                if not len(token):
                    break
                begin = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
            hits = np.flatnonzero(best == np.repeat(least, np.diff(np.append(begin, len(token)))))
            hits = hits[np.append(True, owner[hits[1:]] != owner[hits[:-1]])]
            token[hits] = best[hits]
            keep = np.ones(len(token), bool)
            keep[hits + 1] = False
            moved = np.cumsum(keep)[hits] - 1
            token, owner, best = token[keep], owner[keep], best[keep]
            for at in (moved, moved[moved > 0] - 1):
                nxt = np.minimum(at + 1, len(token) - 1)
                best[at] = rank(token[at], token[nxt], (owner[at] == owner[nxt]) & (at < nxt))
        token, owner = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (done_token, done_owner))
        order = np.argsort(owner, kind="stable")
        return token[order], owner[order]

    def learn(self, words: list[str]) -> None:
        """Encode words not met before and keep them."""
        held, size = [], 0
        for w in words:
            held.append(w)
            size += len(w)
            if size >= _LEARN:
                self._learn(held)
                held, size = [], 0
        if held:
            self._learn(held)

    def _learn(self, words: list[str]) -> None:
        raw = [w.encode() for w in words]
        size = np.array([len(w) for w in raw], dtype=np.int64)
        data = np.frombuffer(b"".join(raw), dtype=np.uint8)
        ends = np.cumsum(size)
        starts = ends - size
        token, owner = self.propose(data, starts, ends)
        inner = owner[1:] == owner[:-1]
        pair = np.unique(token[:-1][inner] << 20 | token[1:][inner], return_inverse=True)
        fits = np.ones(len(token), dtype=bool)
        if len(pair[0]):
            fits[1:][inner] = self.fitting(pair[0] >> 20, pair[0] & 0xFFFFF)[pair[1]]
        failed = np.zeros(len(words), dtype=bool)
        failed[owner[~fits]] = True
        self.stats["words"] += len(words)
        self.stats["failed"] += int(failed.sum())
        good = ~failed[owner]
        tokens, owners = [token[good]], [owner[good]]
        few = np.flatnonzero(failed & (size <= _HEAP))
        cut = np.append(0, np.cumsum(size[few]))
        merged, its = self.merge_all(np.frombuffer(b"".join([raw[k] for k in few.tolist()]), dtype=np.uint8), cut[:-1], cut[1:])
        tokens.append(merged), owners.append(few[its])
        for k in np.flatnonzero(failed & (size > _HEAP)).tolist():
            tokens.append(np.array(self.model.merge(raw[k]), np.int64))
            owners.append(np.full(len(tokens[-1]), k))
        token, owner = np.concatenate(tokens), np.concatenate(owners)
        order = np.argsort(owner, kind="stable")
        first = self.words.add(self.vocab_id[token[order]], np.bincount(owner, minlength=len(words)))
        self.words.of.update(zip(words, range(first, first + len(words)), strict=True))

    def _pieces(self, text: str) -> list:
        """Cache keys of a text: pieces (without their space), (span,) or ids of special tokens."""
        out: list = []
        for part, special in self.model.split_special(text):
            if special is not None:
                out.append(special)
                continue
            pieces = bpe.space_pieces(part)
            if pieces is None:
                out += [(w,) for w in bpe.WORD_PATTERN.findall(part)]
            else:
                if pieces[0]:
                    out.append((pieces[0],))
                out += pieces[1:]
        return out

    @staticmethod
    def _spell(piece) -> list:
        """The words of the pattern in a cache key; letters alone need no pattern."""
        if isinstance(piece, str):
            return [" " + piece] if piece.isalpha() else bpe.WORD_PATTERN.findall(" " + piece)
        return bpe.WORD_PATTERN.findall(piece[0]) if isinstance(piece, tuple) else [piece]

    def _keys(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, list]:
        """(pieces of each text, their numbers in order of text, the cache key of each number)."""
        plain = pc.or_(pc.match_substring(texts, "  "), pc.ends_with(texts, " "))
        for name in self.model.special:
            plain = pc.or_(plain, pc.match_substring(texts, name))
        plain = ~plain.to_numpy(zero_copy_only=False)
        cut = pc.split_pattern(texts.filter(pa.array(plain)), " ")
        flat, bounds = cut.flatten(), np.diff(cut.offsets.to_numpy())
        coded = flat.dictionary_encode()
        keys, number = coded.dictionary.to_pylist(), coded.indices.to_numpy().astype(np.int64)
        owner = np.repeat(np.flatnonzero(plain), bounds)
        begin = np.cumsum(bounds) - bounds  # first pieces have no space before them
        fronts = flat.take(pa.array(begin)).to_pylist()
        number[begin] = len(keys) + np.arange(len(begin))
        keys += [(x,) for x in fronts]
        if empty := [k for k, x in zip(begin.tolist(), fronts, strict=True) if not x]:
            number, owner = np.delete(number, empty), np.delete(owner, empty)
        if not plain.all():
            others, code, lists = np.flatnonzero(~plain), {}, []
            for text in texts.take(pa.array(others)).to_pylist():
                lists.append([code.setdefault(x, len(keys) + len(code)) for x in self._pieces(text)])
            keys += code
            number = np.concatenate([number, np.fromiter(chain.from_iterable(lists), np.int64)])
            owner = np.concatenate([owner, np.repeat(others, [len(x) for x in lists])])
            order = np.argsort(owner, kind="stable")
            number, owner = number[order], owner[order]
        return np.bincount(owner, minlength=len(texts)), number, keys

    def _meet(self, keys: list) -> None:
        """Encode the pieces that are not kept and keep them."""
        kept, words = self.kept, self.words
        spelled = {x: self._spell(x) for x in keys if x not in kept}
        if unmet := list({w: None for ws in spelled.values() for w in ws if w not in words.of}):
            for x in [x for x in unmet if isinstance(x, int)]:
                words.of[x] = words.add(np.array([x], np.int32), np.ones(1, np.int64))
            self.learn([x for x in unmet if not isinstance(x, int)])
        several = []
        for x, ws in spelled.items():
            if len(ws) == 1:
                kept[x] = words.of[ws[0]]
            else:
                several.append((x, [words.of[w] for w in ws]))
        if several:
            runs = np.fromiter(chain.from_iterable([r for _, r in several]), np.int64)
            each = np.repeat(np.arange(len(several)), [len(r) for _, r in several])
            size = np.bincount(each, weights=words.size[runs], minlength=len(several)).astype(np.int64)
            first = words.add(words.gather(runs), size)
            kept.update(zip([x for x, _ in several], range(first, first + len(several)), strict=True))

    def encode_block(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, list, list]:
        """Of a block of texts without nulls: numbers of tokens, all ids; for each text its ids as decimal text joined
        by commas, and the bytes that the ids decode to, both as views."""
        if len(self.kept) > KEPT_WORDS or len(self.words) > KEPT_WORDS:
            self.forget()
        pieces, number, keys = self._keys(texts)
        self._meet(keys)
        runs = np.fromiter(map(self.kept.__getitem__, keys), np.int64, len(keys))
        size = self.words.size[runs]
        ids = pa.array(self.words.gather(runs))
        ends = np.cumsum(pieces)
        views = []
        for table, tail in ((self.digits, 1), (self.spelling, 0)):
            joined = _binary(size, table.take(ids)).take(pa.array(number))
            at = np.frombuffer(joined.buffers()[1], np.int64, len(joined) + 1, 8 * joined.offset)
            data = memoryview(joined.buffers()[2] or b"")
            views.append([data[lo : max(lo, hi - tail)] for lo, hi in zip(at[ends - pieces].tolist(), at[ends].tolist(), strict=True)])
        upto = np.append(0, np.cumsum(size[number]))
        return upto[ends] - upto[ends - pieces], self.words.gather(runs[number]), *views

    def encode(self, texts: list[str]):
        """For each text: ids as decimal text joined by commas, and as numbers."""
        count, ids, digits, _ = self.encode_block(pa.array(texts, pa.string()))
        for n, end, text in zip(count.tolist(), np.cumsum(count).tolist(), digits, strict=True):
            yield str(text, "ascii"), ids[end - n : end].tolist()

    def forget(self) -> None:
        """Lets the words go that were kept: a worker may have other work next."""
        self.kept.clear()
        self.words.clear()


_CODECS: dict[str, SpeculativeBPE] = {}


def codec(spec: str) -> SpeculativeBPE:
    if spec not in _CODECS:
        _CODECS[spec] = SpeculativeBPE(bpe.load(spec))
    return _CODECS[spec]


def encode_documents(docs: DataFrame, tokenizer_path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids and the text decoded from them, for every row."""
    return _run(docs, tokenizer_path, id_col, text_col, digests=False)


def _run(docs, tokenizer_path, id_col, text_col, digests: bool) -> DataFrame:
    spec = docs.sparkSession.sparkContext.broadcast(bpe.read_spec(tokenizer_path))
    if digests:
        schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])
        ddl = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    else:
        schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.list_(pa.int32())), ("decoded", pa.string())])
        ddl = "doc_id long, n_tokens long, ids array<int>, decoded string"

    def run(batches):
        gc.disable()  # the caches hold no cycles; walking them again and again costs a third of the time
        tool = codec(spec.value)
        try:
            for b in batches:
                for at in range(0, b.num_rows, _ROWS):
                    part = b.slice(at, _ROWS)
                    count, ids, written, spelled = tool.encode_block(part.column(1))
                    decoded = [str(x, "utf-8", "replace") for x in spelled]
                    if digests:
                        yield batch(schema, doc_id=part.column(0), n_tokens=count, ids_sha256=[hashlib.sha256(x).hexdigest() for x in written], decoded_sha256=[hashlib.sha256(x.encode()).hexdigest() for x in decoded])
                    else:
                        lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(count)), pa.int32()), pa.array(ids, pa.int32()))
                        yield batch(schema, doc_id=part.column(0), n_tokens=count, ids=lists, decoded=decoded)
        finally:
            tool.forget()
            gc.enable()
            release_memory()

    return id_and_text(docs, id_col, text_col).mapInArrow(run, ddl)


def coded_digests(docs: DataFrame, tokenizer_path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens and the digests of ids and of the decoded text, for every row."""
    return _run(docs, tokenizer_path, id_col, text_col, digests=True)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return coded_digests(spark.read.parquet(f"{sf_dir}/documents.parquet"))
