"""Token counts by a compiled finite-state transducer over whole texts.

The transducer reads characters. Its state has two parts: where the pre-tokenizer's pattern stands (in a
run of letters, numbers, other signs or white space, after an apostrophe, ...) and where the open word
stands. The encoding of a word's prefix ends in the one sound token that fits the token before it, so the
number of tokens of each longer prefix follows from finitely much: for every start from which a token may
still grow, its place in the token trie, the token before that start and how many tokens fewer its prefix
has. Every transition is annotated with the change of the number of tokens that the text would have if it
ended there; the change may be negative, as a longer token replaces several, and as a run of white space
gives its last character away to the next word. States are determinised when they are first reached and
kept in a table of bounded size; transitions lie in a hash table in arrays, so thousands of chunks take a
step together.

Every text is cut into chunks. What a chunk does is a map from states to (state, tokens). Its entries are
made for the states that can arrive: first for the one that the characters before the chunk lead to, then
for what the chunk before really sends, until nothing is missing (one round, but for texts whose words
are longer than LOOK). The maps of neighbours compose, (f then g)(s) = g(f(s)) with both counts, and a
parallel prefix scan composes all chunks of all texts of a block in log n rounds of array steps.

Defined results: null and empty texts have 0 bytes and 0 tokens; repeated rows each get their row; the
strings of special tokens count as one token, as the library does by default. Memory is bounded whatever
a text's length: a long text goes through in blocks, and the state at a block's end is carried over.
"""

from __future__ import annotations

import gc

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from gridloom.llm import bpe
from gridloom.llm.common import batch, id_and_text, release_memory
from gridloom.llm.flat_hash import FlatHash

#: Characters of a chunk, characters read before it for the first guess, characters of a block.
CHUNK, LOOK, BLOCK = 128, 32, 1 << 18
KEPT_STATES = 200_000
#: Symbols from here on stand for special tokens: they end all words and count one.
_SPECIAL = 0x110000
_LETTER, _NUMBER, _SIGN, _WHITE = range(4)
_CLASSES = ((regex.compile(r"\s"), _WHITE), (regex.compile(r"\p{L}"), _LETTER), (regex.compile(r"\p{N}"), _NUMBER))
# fixed values: the contractions of the pre-tokenizer pattern, by the character after the apostrophe
_SHORT, _LONG = frozenset("stmd"), {"r": "e", "v": "e", "l": "l"}


class CountTransducer:
    """Deterministic transducer over characters, compiled lazily from a byte-level BPE file."""

    def __init__(self, model: bpe.ByteBPE):
        self.model = model
        self.child: list[dict[int, int]] = [{}]
        self.token_at: list[int] = [-1]
        for token, word in enumerate(model.token_bytes):
            node = 0
            for b in word:
                if b not in self.child[node]:
                    self.child[node][b] = len(self.child)
                    self.child.append({})
                    self.token_at.append(-1)
                node = self.child[node][b]
            if model.sound[token]:
                self.token_at[node] = token
        self.kind: dict[str, int] = {}
        self.fit: dict[tuple[int, int], bool] = {}
        self.reset()

    def reset(self) -> None:
        """Forgets all states; state 0 is the start."""
        self.fit.clear()
        self.open_ = ((0, -1, 0),)
        self.moves: dict[tuple, tuple[tuple, int]] = {}
        self.states: list[tuple] = [("start",)]
        self.number: dict[tuple, int] = {("start",): 0}
        self.edges = FlatHash()

    def intern(self, state: tuple) -> int:
        n = self.number.get(state)
        if n is None:
            n = self.number[state] = len(self.states)
            self.states.append(state)
        return n

    # the open word: items (trie node of a growing token, token before its start, how many tokens fewer)

    def _fits(self, before: int, token: int) -> bool:
        known = self.fit.get((before, token))
        if known is None:
            known = self.fit[before, token] = self.model.fits(before, token)
        return known

    def _grow(self, items: tuple, byte: int) -> tuple[tuple, int]:
        grown, last, change = [], -1, 0
        for node, before, fewer in items:
            to = self.child[node].get(byte)
            if to is None:
                continue
            token = self.token_at[to]
            if token >= 0 and last < 0 and (before < 0 or self._fits(before, token)):
                last, change = token, fewer + 1
            if self.child[to]:
                grown.append((to, before, fewer))
        return (*((to, before, fewer - change) for to, before, fewer in grown), (0, last, 0)), change

    def word(self, items: tuple, char: str) -> tuple[tuple, int]:
        """(items, change of the word's tokens) after another character."""
        known = self.moves.get((items, char))
        if known is None:
            total, now = 0, items
            for b in char.encode("utf-8", "surrogatepass"):
                now, change = self._grow(now, b)
                total += change
            known = now, total
            if items is self.open_ or len(items) < 2:  # the beginnings of words come again and again
                self.moves[items, char] = known
        return known

    # the pattern around the word

    def _class(self, char: str) -> int:
        kind = self.kind.get(char)
        if kind is None:
            kind = self.kind[char] = next((k for p, k in _CLASSES if p.match(char)), _SIGN)
        return kind

    def _begin(self, char: str) -> tuple[tuple, int]:
        """A new piece of the pattern begins with this character."""
        kind = self._class(char)
        items, n = self.word(self.open_, char)
        if kind == _WHITE:
            return ("white", self.open_, char), n
        return ("quote" if char == "'" else kind, items), n

    def move(self, state: tuple, char: str) -> tuple[tuple, int]:
        """(state, change of the text's tokens) after a character."""
        where = state[0]
        if where == "start":
            return self._begin(char)
        if where == "white":
            run, last = state[1:]
            with_last, given = self.word(run, last)
            if self._class(char) == _WHITE:
                return ("white", with_last, char), self.word(with_last, char)[1]
            if last != " ":  # the run ends before its last character, which is a piece of its own
                begun, n = self._begin(char)
                return begun, n + self.word(self.open_, last)[1] - given
            spaced, one = self.word(self.open_, " ")
            items, n = self.word(spaced, char)
            return (self._class(char), items), one + n - given
        if where == "quote":
            items, n = self.word(state[1], char)
            if char in _SHORT:
                return ("start",), n
            if char in _LONG:
                alone, one = self.word(self.open_, char)
                return ("quoted", char, items, alone, n - one), one
            return ((_SIGN, items), n) if self._class(char) == _SIGN else self._begin(char)
        if where == "quoted":
            first, whole, alone, more = state[1:]
            if char == _LONG[first]:
                return ("start",), more + self.word(whole, char)[1]
            if self._class(char) == _LETTER:
                items, n = self.word(alone, char)
                return (_LETTER, items), n
            return self._begin(char)
        if self._class(char) == where:
            items, n = self.word(state[1], char)
            return (where, items), n
        return self._begin(char)

    def step(self, state: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(states, changes) of many transitions; those not taken before are determinised."""
        key = state << 21 | symbol
        found = self.edges.get(key)
        new = np.flatnonzero(found < 0)
        if len(new):
            keys = np.unique(key[new])
            values = np.array([self._compile(int(k) >> 21, int(k) & 0x1FFFFF) for k in keys.tolist()], np.int64)
            self.edges.add(keys, values)
            found[new] = values[np.searchsorted(keys, key[new])]
        return found >> 16, (found & 0xFFFF) - (1 << 15)

    def _compile(self, state: int, symbol: int) -> int:
        if symbol >= _SPECIAL:
            nxt, change = ("start",), 1
        else:
            nxt, change = self.move(self.states[state], chr(symbol))
        if not -(1 << 15) <= change < 1 << 15:
            raise OverflowError("a transition changes the count by more than 16 bits hold")
        return self.intern(nxt) << 16 | change + (1 << 15)

    def run(self, text: str) -> int:
        """Tokens of a text, one character after the other: the plain reading, for reference."""
        state, total = ("start",), 0
        for char in text:
            state, change = self.move(state, char)
            total += change
        return total


class StateMaps:
    """Maps of chunks as rows (chunk, state in) -> (state out, tokens), sorted."""

    def __init__(self, chunk: np.ndarray, before: np.ndarray, after: np.ndarray, tokens: np.ndarray):
        order = np.lexsort((before, chunk))
        self.chunk, self.before, self.after, self.tokens = (x[order] for x in (chunk, before, after, tokens))
        self.key = self.chunk << 32 | self.before

    def find(self, chunk: np.ndarray, state: np.ndarray) -> np.ndarray:
        """Rows of the entries, -1 where a map has none."""
        key = chunk << 32 | state
        at = np.minimum(np.searchsorted(self.key, key), max(len(self.key) - 1, 0))
        return np.where(self.key[at] == key, at, -1) if len(self.key) else np.full(len(key), -1)

    def joined(self, other: StateMaps) -> StateMaps:
        return StateMaps(*(np.concatenate([getattr(self, k), getattr(other, k)]) for k in ("chunk", "before", "after", "tokens")))

    def scan(self, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(state, tokens) after each chunk when its text begins with its first chunk's first entry.

        ``text``: the text of each chunk, in order. In round k every chunk's map takes in those of the
        2^k chunks before it, within its text: an inclusive prefix scan of compositions.
        """
        n = len(text)
        first = np.flatnonzero(np.append(True, text[1:] != text[:-1]))
        reach = np.arange(n)  # first chunk that a chunk's map has taken in
        begin = np.repeat(first, np.diff(np.append(first, n)))
        now = self
        while (reach > begin).any():
            left = reach - 1
            grow = np.flatnonzero(reach > begin)
            # entries of the map to the left, continued by this chunk's map
            lo, hi = np.searchsorted(now.chunk, left[grow]), np.searchsorted(now.chunk, left[grow], side="right")
            size = hi - lo
            row = np.repeat(lo - np.append(0, np.cumsum(size)[:-1]), size) + np.arange(size.sum())
            here = np.repeat(grow, size)
            there = now.find(here, now.after[row])
            stay = np.ones(n, bool)
            stay[grow] = False
            keep = stay[now.chunk]
            now = StateMaps(
                np.concatenate([now.chunk[keep], here]), np.concatenate([now.before[keep], now.before[row]]),
                np.concatenate([now.after[keep], now.after[there]]), np.concatenate([now.tokens[keep], now.tokens[row] + now.tokens[there]]),
            )
            reach = reach.copy()
            reach[grow] = reach[left[grow]]
        at = np.searchsorted(now.chunk, np.arange(n))
        return now.after[at], now.tokens[at]


def _run_lanes(counter: CountTransducer, symbols: np.ndarray, start: np.ndarray, end: np.ndarray, state: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(states, tokens) after symbols[start:end] of every lane, all lanes in step."""
    state, total = state.copy(), np.zeros(len(start), np.int64)
    order = np.argsort(start - end, kind="stable")  # longest first: those still running are a prefix
    length = (end - start)[order]
    s, t, at = state[order], total[order], start[order]
    running = len(order)
    for k in range(int(length[0]) if len(length) else 0):
        running = int(np.searchsorted(-length[:running], -k, side="left"))
        s[:running], change = counter.step(s[:running], symbols[at[:running] + k])
        t[:running] += change
    state[order], total[order] = s, t
    return state, total


def chunk_maps(counter: CountTransducer, symbols: np.ndarray, start: np.ndarray, end: np.ndarray, text: np.ndarray, known: np.ndarray, look: int = LOOK) -> StateMaps:
    """Maps of the chunks with entries for all states that arrive; ``known``: the state before a text's first chunk, -1 for others."""
    n = len(start)
    first = known >= 0
    begin = np.repeat(start[first], np.diff(np.append(np.flatnonzero(first), n)))
    guess = np.where(first, known, 0)
    rest = np.flatnonzero(~first)
    guess[rest] = _run_lanes(counter, symbols, np.maximum(start[rest] - look, begin[rest]), start[rest], np.zeros(len(rest), np.int64))[0]
    after, tokens = _run_lanes(counter, symbols, start, end, guess)
    maps = StateMaps(np.arange(n), guess, after, tokens)
    while True:
        nxt = maps.chunk + 1
        inner = np.flatnonzero((nxt < n) & ~first[np.minimum(nxt, n - 1)])
        lacks = inner[maps.find(nxt[inner], maps.after[inner]) < 0]
        if not len(lacks):
            return maps
        wanted = np.unique(nxt[lacks] << 32 | maps.after[lacks])
        chunk, state = wanted >> 32, wanted & 0xFFFFFFFF
        maps = maps.joined(StateMaps(chunk, state, *_run_lanes(counter, symbols, start[chunk], end[chunk], state)))


def _symbols(text: str, model: bpe.ByteBPE) -> np.ndarray:
    parts = [np.array([_SPECIAL], np.int64) if special is not None else np.frombuffer(part.encode("utf-32-le", "surrogatepass"), np.uint32) for part, special in model.split_special(text)]
    return np.concatenate(parts).astype(np.int64) if parts else np.zeros(0, np.int64)


def count_texts(texts: list[str], counter: CountTransducer, chunk: int = CHUNK, look: int = LOOK, block: int = BLOCK) -> list[int]:
    """Tokens of each text; blocks of at most ``block`` characters go through together."""
    totals = [0] * len(texts)
    held: list[tuple[int, np.ndarray, int]] = []  # (text, symbols, state before them)
    size = 0

    def flush() -> int:
        nonlocal size
        number = np.array([k for k, _, _ in held], np.int64)
        length = np.array([len(s) for _, s, _ in held], np.int64)
        ends = np.cumsum(length)
        pieces = -(-length // chunk)
        text = np.repeat(np.arange(len(held)), pieces)
        inside = np.arange(len(text)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        start = (ends - length)[text] + inside * chunk
        end = np.minimum(start + chunk, ends[text])
        known = np.where(inside == 0, np.array([s for _, _, s in held], np.int64)[text], -1)
        maps = chunk_maps(counter, np.concatenate([s for _, s, _ in held]), start, end, text, known, look)
        after, tokens = maps.scan(text)
        for k, n in zip(number.tolist(), tokens[np.cumsum(pieces) - 1].tolist(), strict=True):
            totals[k] += n
        held.clear()
        size = 0
        state = counter.states[int(after[-1])]
        if len(counter.states) > KEPT_STATES:
            counter.reset()
        return counter.intern(state)

    for k, text in enumerate(texts):
        symbols, before = _symbols(text, counter.model), 0
        for lo in range(0, len(symbols), block):
            part = symbols[lo : lo + block]
            if held and size + len(part) > block:
                flush()
            held.append((k, part, before))
            size += len(part)
            if lo + block < len(symbols):
                before = flush()  # a text that goes on takes its state along
    if held:
        flush()
    return totals


_COUNTERS: dict[str, CountTransducer] = {}


def _counter(spec: str) -> CountTransducer:
    if spec not in _COUNTERS:
        _COUNTERS[spec] = CountTransducer(bpe.load(spec))
    return _COUNTERS[spec]


def token_counts(docs: DataFrame, tokenizer_path: str | None = None, limit: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit (more than ``limit`` tokens) of every row."""
    spec = docs.sparkSession.sparkContext.broadcast(bpe.read_spec(tokenizer_path))
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("over_limit", pa.bool_())])

    def run(batches):
        gc.disable()  # the tables hold no cycles
        counter = _counter(spec.value)
        try:
            for b in batches:
                for at in range(0, b.num_rows, 512):
                    part = b.slice(at, 512)
                    texts = part.column(1).to_pylist()
                    counts = count_texts(texts, counter)
                    yield batch(schema, doc_id=part.column(0), n_bytes=[len(t.encode()) for t in texts], n_tokens=counts, over_limit=[n > limit for n in counts])
        finally:
            gc.enable()
            release_memory()

    return id_and_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
