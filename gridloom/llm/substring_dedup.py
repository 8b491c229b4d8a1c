"""Near-duplicate passages by compact windows.

Tokens are the five-word shingles of a text. Under a hash function, the shingle with the smallest
hash in a stretch of text is the root of the stretch's Cartesian tree, and every subsequence that
contains the root's place c within bounds l..r has that same minimum: the compact window (l, c, r).
Splitting at the root and going on to both sides gives all windows at least as wide as the shortest
passage. Windows of HASHES functions are grouped by their minimum; windows that meet there are
joined as intervals, and two documents are candidates where some passage of both lies in windows
of at least ENOUGH functions. Candidates are verified on their shingle sets (Jaccard 0.8 or more).

Windows are only built where shingles occur in more than one document (counted over the whole corpus;
a passage of another document cannot lie elsewhere). A group is ordered by the text around the minimum
and joined with its first and its last document, and each with the one before, only: a passage that
thousands share gives a few lines for each of them, and documents whose windows go on alike are
neighbours. What these partners leave out verbatim is recovered exactly: every stretch of MIN_WORDS words
of the shared text is looked up by its hash, and documents with the same one are linked with one of them,
so no verbatim passage and no verbatim link is lost whatever the groups.

This first round only settles what need not be compared again. In a second round all members of a group
meet: two windows are left out only where no common passage around their minimum could join two classes or
reach beyond the repeated stretches that are known by then, which the shingles of both windows decide. The
tests grow with the square of a group, the pairs that are handed on and verified with what is still open.
Equal texts are one node from the start.

Result: for each document the word spans of at least MIN_WORDS words that other documents repeat,
and the class of documents connected by such passages. Defined results: null, empty and short texts
have no spans; repetitions inside one document alone do not count; rows that share a doc_id are told
apart by their texts; extra columns are ignored. Nodes are 64-bit hashes of the word sequence.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from gridloom.llm.common import SharedFiles, batch, id_and_text, materialize, release_memory, run_tasks, shuffle_partitions, workspace
from gridloom.llm.graph import connected_components, least_of_group
from gridloom.llm.hash_index import CUT_DDL, CUT_SCHEMA, SharedHashes, cuts, pack40, range_bits, unpack40
from gridloom.llm.textkernel import U, column_words, mix, shingle_hashes, sorted_distinct

WORDS = 5
MIN_WORDS = 50
HASHES = 8
ENOUGH = 2
PERCENT = 80
#: A stretch goes on over this many shingles of one document: two words substituted side by side.
GAP = 12
#: Shingles after (for every other function: before) a minimum that order the windows of a group.
CONTEXT = 16
_SEEDS = mix(np.arange(101, 101 + HASHES, dtype=U))
_STORE = 1 << 24
_BASE = U(0x9E6C63D0676A9A99)


def _texts(column: pa.Array):
    """For blocks of rows: (first row, [word hashes], [shingle hashes])."""
    for row, words, counts in column_words(column):
        ends = np.cumsum(counts).tolist()
        own = [words[e - c : e] for e, c in zip(ends, counts.tolist(), strict=True)]
        yield row, own, [shingle_hashes(w, WORDS) for w in own]


def stretches(shared: np.ndarray, least: int, gap: int = GAP) -> list[tuple[int, int]]:
    """(from, to) of the runs of shared shingles, over gaps of at most ``gap``, at least ``least`` long."""
    return _stretches_at(np.flatnonzero(shared), least, gap)


def _stretches_at(at: np.ndarray, least: int, gap: int) -> list[tuple[int, int]]:
    """``stretches`` of the shared places themselves."""
    if not len(at):
        return []
    cut = (at[1:] - at[:-1] > gap + 1).nonzero()[0]
    if not len(cut):
        return [(int(at[0]), int(at[-1]) + 1)] if at[-1] + 1 - at[0] >= least else []
    lo = [int(at[0]), *at[cut + 1].tolist()]
    hi = [*at[cut].tolist(), int(at[-1])]
    return [(a, b + 1) for a, b in zip(lo, hi, strict=True) if b + 1 - a >= least]


def _context(values: np.ndarray, before: bool) -> np.ndarray:
    """16 bits of a hash of the CONTEXT shingles after each place, or before it."""
    run = values[::-1] if before else values
    sums = np.concatenate([[U(0)], np.cumsum(mix(run), dtype=U), np.zeros(CONTEXT, U)])
    sums[len(run) + 1 :] = sums[len(run)]
    out = (mix(sums[CONTEXT : CONTEXT + len(run)] - sums[: len(run)]) >> U(48)).astype(np.uint16)
    return out[::-1] if before else out


def passage_hashes(shingles: np.ndarray, least: int) -> np.ndarray:
    """Hash of each stretch of ``least`` shingles, from prefix sums of a polynomial."""
    n = len(shingles)
    if n < least:
        return np.zeros(0, U)
    power = np.cumprod(np.concatenate([[U(1)], np.full(n, _BASE, U)]), dtype=U)
    back = np.cumprod(np.concatenate([[U(1)], np.full(n, U(pow(int(_BASE), -1, 2**64)), U)]), dtype=U)
    sums = np.concatenate([[U(0)], np.cumsum(mix(shingles) * power[:n], dtype=U)])
    return mix((sums[least:] - sums[:-least]) * back[: n - least + 1])


def _runs(shared: np.ndarray) -> bytes:
    """First and last + 1 place of each run, as pairs of 32-bit numbers."""
    edge = np.flatnonzero(np.diff(np.concatenate([[0], shared.astype(np.int8), [0]])))
    return edge.astype(np.uint32).tobytes()


def uncovered(shared: bytes, spans: list[tuple[int, int]], least: int, few: int) -> np.ndarray:
    """Sorted places of the shared runs that no span covers, as far as ``few`` of them lie within ``least`` places.

    A near copy shares that many places in some stretch of that length.
    """
    edge = np.frombuffer(shared, np.uint32).astype(np.int64).reshape(-1, 2)
    if not len(edge):
        return np.zeros(0, np.int64)
    bare = np.zeros(int(edge[-1, 1]), bool)
    for lo, hi in edge.tolist():
        bare[lo:hi] = True
    for lo, hi in spans:
        bare[lo:hi] = False
    at = np.flatnonzero(bare)
    dense = np.flatnonzero(at[few - 1 :] - at[: len(at) - few + 1] < least) if len(at) >= few else at[:0]
    inside = np.zeros(len(at) + 1, np.int64)
    inside[dense] += 1
    np.subtract.at(inside, dense + few, 1)
    return at[np.cumsum(inside[:-1]) > 0]


def compact_windows(values: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """(l, c, r), bounds inclusive, of every node of the Cartesian tree that spans ``least`` or more."""
    found, open_ = [], [(0, len(values) - 1)]
    while open_:
        lo, hi = open_.pop()
        if hi - lo + 1 < least:
            continue
        part = values[lo : hi + 1]
        c = lo + int(part.argmin())
        if hi - c > 2 * (c - lo) and (ties := np.flatnonzero(part == values[c])).size > 1:
            c = lo + int(ties[np.abs(ties - (hi - lo) // 2).argmin()])  # of equal minima the middle one: a repeated word gives no chain
        found.append((lo, c, hi))
        open_ += [(lo, c - 1), (c + 1, hi)]
    return found


def trimmed(shared_at: np.ndarray, windows: np.ndarray, least: int) -> np.ndarray:
    """Windows (l, c, r) between their outer shared shingles; those whose centre is not shared go: they meet nothing."""
    if not len(windows) or not len(shared_at):
        return windows[:0]
    l, c, r = windows.T
    i, j, k = np.searchsorted(shared_at, l), np.searchsorted(shared_at, c), np.searchsorted(shared_at, r + 1)
    last = len(shared_at) - 1
    l, r = shared_at[np.minimum(i, last)], shared_at[np.maximum(k - 1, 0)]
    stay = (i < k) & (j < k) & (shared_at[np.minimum(j, last)] == c) & (r - l + 1 >= least)
    return np.stack([l, c, r], axis=1)[stay]


def common_interval(windows: list[tuple] | np.ndarray, least: int, enough: int) -> bool:
    """Whether one passage of x and one of the hub lie in windows of enough functions.

    windows: (function, l, c, r, hub l, hub c, hub r), or these seven as the rows of an array
    """
    if enough == 2:  # any two windows of different functions, held against each other at once
        every = windows if isinstance(windows, np.ndarray) else np.array(windows, np.int64).T
        for some in (every[:, :48], every) if every.shape[1] > 48 else (every,):
            ok = some[0][:, None] != every[0]
            for (l, c, r), (l2, c2, r2) in ((some[1:4], every[1:4]), (some[4:7], every[4:7])):
                start, end = np.maximum(l[:, None], l2), np.minimum(r[:, None], r2)
                ok &= (start <= np.minimum(c[:, None], c2)) & (end >= np.maximum(c[:, None], c2)) & (end - start + 1 >= least)
            if ok.any():
                return True
        return False
    for start in sorted({w[1] for w in windows}):
        active = [w for w in windows if w[1] <= start <= w[2]]
        if len({w[0] for w in active}) < enough:
            continue
        for end in {w[3] for w in active}:
            if end - start + 1 < least:
                continue
            inside = [w for w in active if w[2] <= end <= w[3]]
            for hub_start in {w[4] for w in inside}:  # the hub's passage, within any of the same windows
                near = [w for w in inside if w[4] <= hub_start <= w[5]]
                for hub_end in {w[6] for w in near}:
                    if hub_end - hub_start + 1 >= least and len({w[0] for w in near if w[5] <= hub_end <= w[6]}) >= enough:
                        return True
    return False


def distinct_windows(w: np.ndarray) -> np.ndarray:
    """The different columns of what two documents met with."""
    code = mix(w[0].astype(U))  # mixed before a row is added: function and place are not to make up for each other
    for row in w[1:]:
        code = mix(code * U(3) + row.astype(U))
    return w[:, np.unique(code, return_index=True)[1]]


def verified(a: np.ndarray, b: np.ndarray, least: int, percent: int = PERCENT) -> list[tuple[int, int, int, int]]:
    """Passages (a from, a to, b from, b to) of two shingle sequences with enough Jaccard similarity."""
    if not len(a) or not len(b):
        return []
    order = np.argsort(b, kind="stable")
    sorted_b, sorted_a = b[order], np.sort(a)
    at = np.minimum(np.searchsorted(sorted_b, a), len(b) - 1)
    in_a = sorted_b[at] == a
    here = np.flatnonzero(in_a)
    there = order[at[here]]  # the first such place of b
    again = int(np.count_nonzero(sorted_a[1:] == sorted_a[:-1]))
    once = not again and not (sorted_b[1:] == sorted_b[:-1]).any()
    in_b = _member(b, sorted_a)
    out = _aligned(a, b, here, there, once, least, percent)
    if out:  # nothing is left where a passage could be
        rest_a, rest_b = in_a.copy(), in_b.copy()
        for lo, hi, s, e in out:
            rest_a[lo:hi] = False
            rest_b[s:e] = False
        if not stretches(rest_a, least) and not stretches(rest_b, least):
            return out
    here_b = np.flatnonzero(in_b)
    for gap in (GAP, 9, WORDS, 0):
        mine_at, todo_b = _stretches_at(here, least, gap), _stretches_at(here_b, least, gap)
        if not mine_at or not todo_b:
            break  # smaller gaps only give shorter stretches
        met = _met(a, b, here, there, mine_at, todo_b, once, percent)
        if 100 * max((n for rows in met.values() for *_, n, _ in rows), default=0) < percent * (least - again):
            break  # a passage has that many different shingles in common; smaller gaps only give fewer
        left = False
        for i, (lo, hi) in enumerate(mine_at):
            if any(x <= lo and hi <= y for x, y, _, _ in out):
                continue
            whole = False
            for j, x, y, s, e, n, passes in met.get(i, ()):
                if passes:
                    out.append((lo, hi, *todo_b[j]))
                    whole = True
                    continue
                # one lies within the other's stretch: its place there, seen from both sides
                if e - s < least or y - x < least:
                    continue
                mine, theirs = (y - x, e - s) if once else (len(sorted_distinct(a[x:y])), len(sorted_distinct(b[s:e])))
                if 100 * n >= percent * (mine + theirs - n):
                    out.append((x, y, s, e))
            left |= not whole
        if not left:
            break  # stretches with smaller gaps lie within these
    return out


def _met(a: np.ndarray, b: np.ndarray, here: np.ndarray, there: np.ndarray, mine_at: list, todo_b: list, once: bool, percent: int) -> dict[int, list[tuple]]:
    """For each stretch of a, those of b with common shingles: (number, a from, to, b from, to, common, similar as wholes).

    From and to bound the common shingles within both stretches. ``once``: no shingle occurs twice in either text.
    """
    lo_a, hi_a, lo_b, hi_b = (np.array(x) for x in (*zip(*mine_at, strict=True), *zip(*todo_b, strict=True)))

    def within(at, lo, hi):
        k = np.searchsorted(lo, at, side="right") - 1
        k[at >= hi[k]] = -1  # of places before the first stretch k is -1 already
        return k

    if once:
        i, j = within(here, lo_a, hi_a), within(there, lo_b, hi_b)
        size_a, size_b = hi_a - lo_a, hi_b - lo_b
        x0 = x1 = here
        s0 = s1 = there
    else:
        # each shingle's first and last place in a stretch; a shingle may lie in several stretches of both
        ids, code = np.unique(np.concatenate([a, b]), return_inverse=True)

        def places(code, lo, hi):
            at = np.concatenate([np.arange(x, y) for x, y in zip(lo.tolist(), hi.tolist(), strict=True)])
            key, first = np.unique(np.repeat(np.arange(len(lo)), hi - lo) * np.int64(len(ids)) + code[at], return_index=True)
            last = np.zeros(len(key), np.int64)
            owner, word = key // len(ids), key % len(ids)
            every = np.repeat(np.arange(len(lo)), hi - lo) * np.int64(len(ids)) + code[at]
            np.maximum.at(last, np.searchsorted(key, every), at)
            return owner, word, at[first], last, np.bincount(owner, minlength=len(lo))

        own_a, word_a, first_a, last_a, size_a = places(code[: len(a)], lo_a, hi_a)
        own_b, word_b, first_b, last_b, size_b = places(code[len(a) :], lo_b, hi_b)
        by = np.argsort(word_b, kind="stable")
        begin, end = np.searchsorted(word_b[by], word_a), np.searchsorted(word_b[by], word_a, side="right")
        k = np.repeat(np.arange(len(word_a)), end - begin)
        m = by[np.arange(len(k)) - np.repeat(np.cumsum(end - begin) - (end - begin), end - begin) + begin[k]]
        i, j, x0, x1, s0, s1 = own_a[k], own_b[m], first_a[k], last_a[k], first_b[m], last_b[m]
    both = np.flatnonzero((i >= 0) & (j >= 0))
    if not len(both):
        return {}
    pair = i[both] * len(lo_b) + j[both]
    both = both[np.argsort(pair, kind="stable")]
    pair = np.sort(pair)
    cut = np.flatnonzero(np.append(True, pair[1:] != pair[:-1]))
    n = np.diff(np.append(cut, len(pair)))
    i, j = pair[cut] // len(lo_b), pair[cut] % len(lo_b)
    passes = 100 * n >= percent * (size_a[i] + size_b[j] - n)
    low = lambda v: np.minimum.reduceat(v[both], cut).tolist()
    high = lambda v: (np.maximum.reduceat(v[both], cut) + 1).tolist()
    out: dict[int, list[tuple]] = {}
    for k, *row in zip(i.tolist(), j.tolist(), low(x0), high(x1), low(s0), high(s1), n.tolist(), passes.tolist(), strict=True):
        out.setdefault(k, []).append(tuple(row))
    return out


def _aligned(a: np.ndarray, b: np.ndarray, here: np.ndarray, there: np.ndarray, once: bool, least: int, percent: int) -> list[tuple[int, int, int, int]]:
    """Passages along which the two texts run side by side, at a distance that changes by GAP at most at once."""
    if len(here) < percent * least // 100:
        return []
    cut = np.flatnonzero((np.diff(here) > GAP + 1) | (np.abs(np.diff(there - here)) > GAP))
    first, last = np.append(0, cut + 1), np.append(cut, len(here) - 1)
    lo, hi, s, e = here[first], here[last] + 1, np.minimum.reduceat(there, first), np.maximum.reduceat(there, first) + 1
    out = []
    for k in np.flatnonzero((hi - lo >= least) & (e - s >= least)).tolist():
        x, y, p, q = int(lo[k]), int(hi[k]), int(s[k]), int(e[k])
        if once:
            mine, theirs, n = y - x, q - p, int(last[k] - first[k]) + 1
        else:
            of_a, of_b = sorted_distinct(a[x:y]), sorted_distinct(b[p:q])
            mine, theirs, n = len(of_a), len(of_b), int(np.count_nonzero(_member(of_a, of_b)))
        if 100 * n >= percent * (mine + theirs - n):
            out.append((x, y, p, q))
    return out


def _member(a: np.ndarray, sorted_b: np.ndarray) -> np.ndarray:
    if not len(sorted_b):
        return np.zeros(len(a), bool)
    return sorted_b[np.minimum(np.searchsorted(sorted_b, a), len(sorted_b) - 1)] == a


_KIND = np.dtype([("value", "<u8"), ("fn", "u1"), ("ctx", "<u2"), ("l", "<u4"), ("c", "<u4"), ("r", "<u4")])
_MEET = np.dtype([("fn", "u1"), ("l", "<u4"), ("c", "<u4"), ("r", "<u4"), ("hl", "<u4"), ("hc", "<u4"), ("hr", "<u4")])


def _kinds(values: np.ndarray, fn: int, ctx: np.ndarray, windows: list, shared_at: np.ndarray, lo: int, least: int) -> np.ndarray:
    """Trimmed windows of one function over the stretch that begins at ``lo``."""
    w = trimmed(shared_at, np.array(windows, np.int64).reshape(-1, 3) + lo, least)
    out = np.empty(len(w), _KIND)
    out["value"], out["fn"], out["ctx"] = values[w[:, 1] - lo], fn, ctx[w[:, 1] - lo]
    out["l"], out["c"], out["r"] = w.T
    return out


def _document_rows(docs: DataFrame, least: int, uri: str) -> DataFrame:
    """doc_id, node, n_words; for texts with stretches: where the shingles are stored, and the windows."""
    shared = SharedHashes.build(docs.select("text"), lambda b: (sorted_distinct(s) for _, _, all_ in _texts(b.column(0)) for s in all_ if len(s) >= least), "shingle-counts")
    schema = pa.schema([("doc_id", pa.int64()), ("node", pa.int64()), ("n_words", pa.int64()), ("file", pa.string()), ("at", pa.int64()), ("size", pa.int64()), ("windows", pa.binary()), ("shared", pa.binary())])

    def run(batches):
        from pyspark import TaskContext

        reader, files, part = shared.reader(), SharedFiles(uri), TaskContext.get().partitionId()
        held, size, number = [], 0, 0
        for b in batches:
            for row, words, shingles in _texts(b.column(1)):
                lengths = np.array([len(s) for s in shingles], dtype=np.int64)
                counts = np.split(reader.counts(np.concatenate(shingles)), np.cumsum(lengths)[:-1])
                out: dict[str, list] = {k: [] for k in schema.names}
                for w, s, c in zip(words, shingles, counts, strict=True):
                    place = (np.arange(len(w), dtype=U) * U(0x9E3779B97F4A7C15)) | U(1)
                    out["node"].append(int(mix(np.array([np.add.reduce(mix(w * place)) + U(len(w))], U)).view(np.int64)[0]) if len(w) else None)
                    out["n_words"].append(len(w))
                    found = [(lo, hi) for lo, hi in stretches(c > 1, least)] if len(s) >= least else []
                    if not found:
                        for k in ("file", "at", "size", "windows", "shared"):
                            out[k].append(None)
                        continue
                    windows, at = [], np.flatnonzero(c > 1)
                    for lo, hi in found:
                        for fn, seed in enumerate(_SEEDS):
                            values = mix(s[lo:hi] ^ seed)
                            ctx = _context(values, fn % 2 == 1)
                            windows.append(_kinds(values, fn, ctx, compact_windows(values, least), at, lo, least))
                    out["file"].append(f"text-{part}-{number}")
                    out["at"].append(size)
                    out["size"].append(len(s))
                    out["windows"].append(np.concatenate(windows).tobytes())
                    out["shared"].append(_runs(c > 1))
                    held.append(s)
                    size += len(s)
                if size * 8 >= _STORE:
                    files.put(f"text-{part}-{number}", b"".join(s.tobytes() for s in held))
                    held, size, number = [], 0, number + 1
                out["doc_id"] = b.column(0).slice(row, len(words))
                yield batch(schema, **out)
        if held:
            files.put(f"text-{part}-{number}", b"".join(s.tobytes() for s in held))
        release_memory()

    ddl = "doc_id long, node long, n_words long, file string, at long, size long, windows binary, shared binary"
    return docs.mapInArrow(run, ddl)


_MET_SCHEMA = pa.schema([("node", pa.int64()), ("hub", pa.int64()), ("fns", pa.int32()), ("meets", pa.binary())])


def _meeting(a: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(smaller node, larger node, what they met with) of pairs of windows; those of one node go."""
    apart = a["node"] != h["node"]
    a, h = a[apart], h[apart]
    flip = a["node"] > h["node"]
    m = np.empty(len(a), _MEET)
    m["fn"] = a["fn"]
    for k in ("l", "c", "r"):
        m[k], m["h" + k] = np.where(flip, h[k], a[k]), np.where(flip, a[k], h[k])
    return np.where(flip, h["node"], a["node"]), np.where(flip, a["node"], h["node"]), m


def _met_rows(x: np.ndarray, y: np.ndarray, m: np.ndarray):
    """Batches of (node, hub, fns, meets), one row for each pair of nodes."""
    order = np.lexsort((m["c"], m["fn"], y, x))
    x, y, m = x[order], y[order], m[order]
    fresh = np.append(True, (x[1:] != x[:-1]) | (y[1:] != y[:-1]) | (m[1:] != m[:-1]))
    x, y, m = x[fresh], y[fresh], m[fresh]
    cut = np.flatnonzero(np.append(True, (x[1:] != x[:-1]) | (y[1:] != y[:-1])))
    stop = np.append(cut[1:], len(x))
    fns = np.bitwise_or.reduceat(1 << m["fn"].astype(np.int32), cut)
    for at in range(0, len(cut), 4096):
        s = slice(at, at + 4096)
        yield batch(_MET_SCHEMA, node=x[cut[s]], hub=y[cut[s]], fns=fns[s].astype(np.int32), meets=[m[i:j].tobytes() for i, j in zip(cut[s], stop[s], strict=True)])


def _meetings(held: DataFrame) -> DataFrame:
    """(node, hub, fns, meets): windows with equal minima, each with those of its group's first and last node.

    Windows are dealt by ranges of their minimum in binary cuts; a range's task sorts them.
    """
    bits = range_bits(held)
    kind = np.dtype([("value", "<u8"), ("node", "<i8"), ("fn", "u1"), ("ctx", "<u2"), ("l", "<u4"), ("c", "<u4"), ("r", "<u4")])

    def pack(w: np.ndarray) -> bytes:
        """Nodes by number, 40 bits of the value beside the range's, bounds as distances from the centre."""
        nodes, number = np.unique(w["node"], return_inverse=True)
        width = 2 if len(nodes) <= 0xFFFF else 4
        columns = [nodes, number.astype(f"<u{width}"), np.ascontiguousarray(w["fn"]), np.ascontiguousarray(w["ctx"]), w["c"] - w["l"], np.ascontiguousarray(w["c"]), w["r"] - w["c"]]
        head = np.array([len(w), len(nodes), width], np.int64).tobytes()
        return head + columns[0].tobytes() + columns[1].tobytes() + pack40(np.ascontiguousarray(w["value"]), bits) + b"".join(c.tobytes() for c in columns[2:])

    def send(batches):
        parts, size = [], 0

        def flush():
            w = np.concatenate(parts)
            w = np.unique(w[np.lexsort((w["l"], w["node"], w["value"]))])
            out = [(r, pack(w[lo:hi])) for r, lo, hi in cuts(w["value"], bits)]
            parts.clear()
            return batch(CUT_SCHEMA, part=[r for r, _ in out], data=[d for _, d in out])

        for b in batches:
            for node, data in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                raw = np.frombuffer(data.as_buffer(), _KIND)
                w = np.empty(len(raw), kind)
                for k in _KIND.names:
                    w[k] = raw[k]
                w["node"] = node
                parts.append(w)
                size += len(w)
                if size >= 1 << 20:
                    yield flush()
                    size = 0
        if size:
            yield flush()
        release_memory()

    def read(data: bytes) -> np.ndarray:
        n, m, width = np.frombuffer(data, np.int64, 3).tolist()
        at = 24
        nodes = np.frombuffer(data, np.int64, m, at)
        at += 8 * m
        w = np.empty(n, kind)
        w["node"] = nodes[np.frombuffer(data, f"<u{width}", n, at)]
        at += width * n
        w["value"] = unpack40(data[at : at + 5 * n])
        at += 5 * n
        for k in ("fn", "ctx", "l", "c", "r"):
            w[k] = np.frombuffer(data, kind[k], n, at)
            at += n * kind[k].itemsize
        w["l"] = w["c"] - w["l"]
        w["r"] += w["c"]
        return w

    def meet(batches):
        found: dict[int, list] = {}
        for b in batches:
            for r, d in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                found.setdefault(r, []).append(d.as_buffer().to_pybytes())
        for r in list(found):
            w = np.concatenate([read(d) for d in found.pop(r)])
            w = w[np.lexsort((w["l"], w["node"], w["ctx"], w["value"]))]
            begin = np.flatnonzero(np.append(True, w["value"][1:] != w["value"][:-1]))
            end = np.append(begin[1:], len(w))
            several = np.minimum.reduceat(w["node"], begin) != np.maximum.reduceat(w["node"], begin)
            begin, end = begin[several], end[several]
            if not len(begin):
                continue
            group = np.repeat(np.arange(len(begin)), end - begin)
            mine = np.repeat(begin - np.append(0, np.cumsum(end - begin)[:-1]), end - begin) + np.arange(len(group))
            sides = []
            # the first and the last node's window, and the one before in the group
            for hub in (begin[group], end[group] - 1, np.maximum(mine - 1, begin[group])):
                sides.append(_meeting(w[mine], w[hub]))
            yield from _met_rows(*(np.concatenate(z) for z in zip(*sides, strict=True)))
        release_memory()

    sent = held.mapInArrow(send, CUT_DDL).repartition(1 << max(0, bits - 1), "part")
    return sent.mapInArrow(meet, "node long, hub long, fns int, meets binary")


#: Windows of the second round: numbers of their text's file and their largest stretch known to be repeated.
_REST = np.dtype([("value", "<u8"), ("node", "<i8"), ("root", "<i8"), ("at", "<i8"), ("file", "<i4"), ("part", "<i4"), ("fn", "u1"), ("bare", "?"), ("l", "<u4"), ("c", "<u4"), ("r", "<u4"), ("lo", "<u4"), ("hi", "<u4")])
_OF_NODE, _OF_WINDOW = ("node", "root", "at", "file", "part"), ("fn", "bare", "l", "c", "r", "lo", "hi")
#: Elements of a table or a block of ``gaining_pairs``.
_TABLE, _TESTS = 1 << 27, 1 << 22


def largest_known(l: np.ndarray, r: np.ndarray, known: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(lo, hi, bare) of windows l..r: the largest part that one known stretch covers, and whether it is not all.

    known: sorted, disjoint (from, to) in shingles, to exclusive
    """
    lo, hi = np.zeros(len(l), np.int64), np.zeros(len(l), np.int64)
    first, last = np.searchsorted(known[:, 1], l, side="right"), np.searchsorted(known[:, 0], r, side="right")
    for k in range(len(known)):
        on = np.flatnonzero((first <= k) & (k < last))
        x, y = np.maximum(known[k, 0], l[on]), np.minimum(known[k, 1], r[on] + 1)
        more = y - x > hi[on] - lo[on]
        lo[on[more]], hi[on[more]] = x[more], y[more]
    return lo, hi, hi - lo < r + 1 - l


def gaining_pairs(texts: list[np.ndarray], centre: np.ndarray, known: list[tuple[int, int]], root: np.ndarray, node: np.ndarray, least: int, percent: int = PERCENT) -> np.ndarray:
    """Pairs (i, j) of a group's windows whose comparison may still give a link or a longer stretch.

    texts: the shingles of each window; centre, known: places in them. Left out are only pairs that cannot: a
    passage lies around the centre, ``percent`` of its shingles are in the other window too, and it joins two
    classes or has a common place outside what is known of one of them. Distinct shingles are bounded by places.
    """
    sizes = np.array([len(t) for t in texts])
    owner = np.repeat(np.arange(len(texts)), sizes)
    ids, code = np.unique(np.concatenate(texts), return_inverse=True)
    entry = np.unique(code * np.int64(len(texts)) + owner)
    spare = sizes - np.bincount(entry % len(texts), minlength=len(texts))  # places that repeat a shingle
    several = np.bincount(entry // len(texts), minlength=len(ids)) > 1
    width = max(1, min(int(several.sum()), _TABLE // len(texts)))
    number = np.where(several, (np.cumsum(several) - 1) % width, width)[code]  # folded if there are too many: more pairs stay
    has = np.zeros((width + 1, len(texts)), bool)  # a row for each shingle: those of a window are copied whole
    has[number, owner] = True
    has[width] = False
    ends, found = np.cumsum(sizes), []
    many_roots = (root != root[0]).any()
    for i in range(len(texts)):
        n, c, (lo, hi) = int(sizes[i]), int(centre[i]), known[i]
        apart = root != root[i]
        every = np.zeros(len(texts), bool)
        if many_roots:
            every[i + 1 :] = apart[i + 1 :]
        if hi - lo < n:
            every |= ~apart
        every = np.flatnonzero(every & (node != node[i]))
        if not len(every) or n < least:
            continue
        own = number[ends[i] - n : ends[i]]
        new = np.ones(n, bool)
        new[lo:hi] = False
        last = np.arange(max(c, least - 1), n)  # where a passage may end
        first = np.minimum(c, last - least + 1)  # and where it begins at the latest
        step = max(1, _TESTS // n)
        for at in range(0, len(every), step):
            j = every[at : at + step]
            dense = 2 * len(j) > j[-1] - j[0]
            common = has[own, j[0] : j[-1] + 1][:, j - j[0]] if dense else has[np.ix_(own, j)]
            enough = 100 * common.sum(axis=0) >= percent * (least - spare[i])
            if not enough.any():
                continue
            j, common = j[enough], np.ascontiguousarray(common[:, enough].T)
            score = np.zeros((len(j), n + 1), np.int32)
            np.cumsum(np.where(common, np.int32(100 - percent), np.int32(-percent)), axis=1, out=score[:, 1:])
            lowest = np.minimum.accumulate(score[:, : c + 1], axis=1)
            slack = -percent * int(spare[i])
            end = score[:, last + 1]
            ok = apart[j] & (end - lowest[:, first] >= slack).any(axis=1)
            rest = np.flatnonzero(~apart[j])
            if len(rest):
                fresh = common[rest] & new
                right = np.where(fresh[:, c:].any(axis=1), c + fresh[:, c:].argmax(axis=1), n)
                gain = ((end[rest] - lowest[rest][:, first] >= slack) & (last >= right[:, None])).any(axis=1)
                left = np.where(fresh[:, : c + 1].any(axis=1), c - fresh[:, c::-1].argmax(axis=1), -1)
                begin = np.minimum(np.maximum(left, 0)[:, None], first)
                gain |= (left >= 0) & (end[rest] - np.take_along_axis(lowest[rest], begin, axis=1) >= slack).any(axis=1)
                ok[rest] = gain
            if ok.any():
                found.append(np.stack([np.full(int(ok.sum()), i), j[ok]], axis=1))
    return np.concatenate(found) if found else np.zeros((0, 2), np.int64)


def _remaining(held: DataFrame, uri: str, least: int) -> DataFrame:
    """(node, hub, fns, meets): all pairs of a group whose comparison may still add to what is known.

    held: one row a node, with its place in the store, windows, class so far and known stretches in words.
    """
    bits = range_bits(held)

    def send(batches):
        parts, size = [], 0

        def flush():
            w = np.concatenate(parts)
            w = w[np.argsort(w["value"], kind="stable")]
            out = []
            for r, lo, hi in cuts(w["value"], bits):
                nodes, at, number = np.unique(w["node"][lo:hi], return_index=True, return_inverse=True)
                columns = [w[k][lo:hi][at] for k in _OF_NODE] + [number.astype("<u4"), w["value"][lo:hi]] + [w[k][lo:hi] for k in _OF_WINDOW]
                out.append((r, np.array([hi - lo, len(nodes)], np.int64).tobytes() + b"".join(np.ascontiguousarray(c).tobytes() for c in columns)))
            parts.clear()
            return batch(CUT_SCHEMA, part=[r for r, _ in out], data=[d for _, d in out])

        for b in batches:
            for node, file, at, root, data, spans in zip(*(b.column(k).to_pylist() for k in range(4)), b.column(4), b.column(5).to_pylist(), strict=True):
                raw = np.frombuffer(data.as_buffer(), _KIND)
                w = np.empty(len(raw), _REST)
                for k in ("value", "fn", "l", "c", "r"):
                    w[k] = raw[k]
                known = np.array([(s["lo"], s["hi"] - WORDS + 1) for s in spans or []], np.int64).reshape(-1, 2)
                w["lo"], w["hi"], w["bare"] = largest_known(raw["l"].astype(np.int64), raw["r"].astype(np.int64), known)
                w["node"], w["root"], w["at"] = node, root, at
                w["part"], w["file"] = (int(k) for k in file.split("-")[1:])
                parts.append(w)
                size += len(w)
                if size >= 1 << 20:
                    yield flush()
                    size = 0
        if size:
            yield flush()
        release_memory()

    def read(data: bytes) -> np.ndarray:
        n, m = np.frombuffer(data, np.int64, 2).tolist()
        w, at = np.empty(n, _REST), 16
        heads = []
        for k in _OF_NODE:
            heads.append(np.frombuffer(data, _REST[k], m, at))
            at += m * _REST[k].itemsize
        number = np.frombuffer(data, "<u4", n, at)
        at += 4 * n
        for k, head in zip(_OF_NODE, heads, strict=True):
            w[k] = head[number]
        for k in ("value", *_OF_WINDOW):
            w[k] = np.frombuffer(data, _REST[k], n, at)
            at += n * _REST[k].itemsize
        return w

    def meet(batches):
        found: dict[int, list] = {}
        for b in batches:
            for r, d in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                found.setdefault(r, []).append(d.as_buffer().to_pybytes())
        texts = _Texts(uri)
        for r in list(found):
            w = np.concatenate([read(d) for d in found.pop(r)])
            w = w[np.lexsort((w["l"], w["node"], w["value"]))]
            begin = np.flatnonzero(np.append(True, w["value"][1:] != w["value"][:-1]))
            differ = lambda k: np.minimum.reduceat(w[k], begin) != np.maximum.reduceat(w[k], begin)  # noqa: B023, E731
            todo = differ("node") & (differ("root") | np.logical_or.reduceat(w["bare"], begin))
            end = np.append(begin[1:], len(w))
            met, size = [], 0
            for lo, hi in zip(begin[todo].tolist(), end[todo].tolist(), strict=True):
                g = w[lo:hi]
                l, n = g["l"].astype(np.int64), (g["r"] - g["l"]).astype(np.int64) + 1
                own = [texts.read(f"text-{p}-{f}", at, k) for p, f, at, k in zip(g["part"].tolist(), g["file"].tolist(), (g["at"] + l).tolist(), n.tolist(), strict=True)]
                known = np.where(g["hi"] > g["lo"], [g["lo"] - l, g["hi"] - l], 0).T.tolist()
                pairs = gaining_pairs(own, g["c"] - l, known, g["root"], g["node"], least)
                if len(pairs):
                    met.append(_meeting(g[pairs[:, 0]], g[pairs[:, 1]]))
                    size += len(pairs)
                if size >= 1 << 20:
                    yield from _met_rows(*(np.concatenate(z) for z in zip(*met, strict=True)))
                    met, size = [], 0
            if met:
                yield from _met_rows(*(np.concatenate(z) for z in zip(*met, strict=True)))
        release_memory()

    rows = held.select("node", "file", "at", "root", "windows", "spans")
    return rows.mapInArrow(send, CUT_DDL).repartition(1 << max(0, bits - 1), "part").mapInArrow(meet, "node long, hub long, fns int, meets binary")


class _Texts:
    """Shingles of nodes in the shared store."""

    def __init__(self, uri: str):
        self.files, self.maps = SharedFiles(uri), {}

    def read(self, file: str, at: int, size: int) -> np.ndarray:
        if file not in self.maps:
            if len(self.maps) > 512:
                self.maps.clear()
            self.maps[file] = self.files.map(file).view(U)
        return np.asarray(self.maps[file][at : at + size])


def _verbatim(held: DataFrame, uri: str, least: int) -> DataFrame:
    """(node, spans, hubs) of the nodes with stretches of ``least`` shingles that other nodes have too.

    held: node, file, at, size, shared; one row a node. Stretches are told apart by 64 bits of a hash,
    dealt by its range; the least node that has one is its hub.
    """
    bits, files_uri = range_bits(held), f"{uri}-verbatim"

    def stretches_of(b):
        """(node, first places, hashes) of each row's stretches within its shared runs."""
        text = _Texts(uri).read
        for node, file, at, size, shared in zip(*(c.to_pylist() for c in b.columns), strict=True):
            edge = np.frombuffer(shared, np.uint32).astype(np.int64).reshape(-1, 2)
            long = edge[edge[:, 1] - edge[:, 0] >= least]
            if len(long):
                s = text(file, at, size)
                yield node, np.concatenate([np.arange(lo, hi - least + 1) for lo, hi in long.tolist()]), np.concatenate([passage_hashes(s[lo:hi], least) for lo, hi in long.tolist()])

    def send(batches):
        values, owners, size = [], [], 0

        def flush():
            value, node = np.concatenate(values), np.concatenate(owners)
            order = np.argsort(value, kind="stable")
            value, node = value[order], node[order]
            out = []
            for r, lo, hi in cuts(value, bits):
                names, number = np.unique(node[lo:hi], return_inverse=True)
                number = number.astype("<u2" if len(names) <= 0xFFFF else "<u4")
                out.append((r, np.array([hi - lo, len(names), number.itemsize], np.int64).tobytes() + names.tobytes() + value[lo:hi].tobytes() + number.tobytes()))
            values.clear(), owners.clear()
            return batch(CUT_SCHEMA, part=[r for r, _ in out], data=[d for _, d in out])

        for b in batches:
            for node, _, hashes in stretches_of(b):
                values.append(sorted_distinct(hashes))
                owners.append(np.full(len(values[-1]), node, np.int64))
                size += len(values[-1])
                if size >= 1 << 20:
                    yield flush()
                    size = 0
        if size:
            yield flush()
        release_memory()

    def merge(batches):
        found: dict[int, list] = {}
        for b in batches:
            for r, d in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                found.setdefault(r, []).append(d.as_buffer().to_pybytes())
        files, done = SharedFiles(files_uri), []
        for r in list(found):
            values, nodes = [], []
            for d in found.pop(r):
                n, m, width = np.frombuffer(d, np.int64, 3).tolist()
                values.append(np.frombuffer(d, U, n, 24 + 8 * m))
                nodes.append(np.frombuffer(d, np.int64, m, 24)[np.frombuffer(d, f"<u{width}", n, 24 + 8 * m + 8 * n)])
            value, node = np.concatenate(values), np.concatenate(nodes)
            order = np.lexsort((node, value))
            value, node = value[order], node[order]
            first = np.flatnonzero(np.append(True, value[1:] != value[:-1]))
            last = np.append(first[1:], len(value)) - 1
            many = node[first] != node[last]
            files.put(f"range-{r}", value[first[many]].tobytes() + node[first[many]].tobytes())
            done.append((r, int(many.sum())))
        yield batch(pa.schema([("part", pa.int32()), ("shared", pa.int64())]), part=[r for r, _ in done], shared=[n for _, n in done])

    schema = pa.schema([("node", pa.int64()), ("spans", pa.list_(pa.struct([("lo", pa.int64()), ("hi", pa.int64())]))), ("hubs", pa.list_(pa.int64()))])

    def look_up(batches):
        files, maps = SharedFiles(files_uri), {}

        def hubs_of(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            order = np.argsort(hashes)
            value, known, hub = hashes[order], np.zeros(len(hashes), bool), np.zeros(len(hashes), np.int64)
            for r, lo, hi in cuts(value, bits):
                if r not in maps:
                    raw = files.map(f"range-{r}")
                    maps[r] = raw[: len(raw) // 2].view(U), raw[len(raw) // 2 :].view(np.int64)
                keys, nodes = maps[r]
                if len(keys):
                    at = np.minimum(np.searchsorted(keys, value[lo:hi]), len(keys) - 1)
                    known[order[lo:hi]], hub[order[lo:hi]] = keys[at] == value[lo:hi], nodes[at]
            return known, hub

        for b in batches:
            for part in (b.slice(at, 256) for at in range(0, b.num_rows, 256)):
                rows = list(stretches_of(part))
                if not rows:
                    continue
                known, hub = hubs_of(np.concatenate([h for _, _, h in rows]))
                out, at = {"node": [], "spans": [], "hubs": []}, 0
                for node, places, hashes in rows:
                    here = slice(at, at + len(hashes))
                    at += len(hashes)
                    if known[here].any():
                        k = places[known[here]]
                        cut = np.flatnonzero(np.diff(k) > least)
                        lo, hi = k[np.append(0, cut + 1)], k[np.append(cut, len(k) - 1)] + least
                        out["node"].append(node)
                        out["spans"].append([{"lo": x, "hi": y} for x, y in zip(lo.tolist(), hi.tolist(), strict=True)])
                        out["hubs"].append(sorted_distinct(hub[here][known[here]]))
                yield batch(schema, **out)

    rows = held.select("node", "file", "at", "size", "shared")
    run_tasks(rows.mapInArrow(send, CUT_DDL).repartition(1 << max(0, bits - 1), "part").mapInArrow(merge, "part int, shared long"))
    return rows.mapInArrow(look_up, "node long, spans array<struct<lo:long,hi:long>>, hubs array<long>")


def _open_nodes(known: DataFrame, least: int) -> DataFrame:
    """(node, file, at, size, root, open): whether a near copy may lie where no verbatim stretch does.

    known: one row a node, with its shared runs, its verbatim spans and its class so far.
    """
    few = PERCENT * least // 100  # of a passage's places, so many are shared at least
    schema = pa.schema([("node", pa.int64()), ("file", pa.string()), ("at", pa.int64()), ("size", pa.int64()), ("root", pa.int64()), ("open", pa.bool_())])

    def run(batches):
        for b in batches:
            open_ = [len(uncovered(shared, [(s["lo"], s["hi"]) for s in spans or []], least, few)) > 0 for shared, spans in zip(b.column(5).to_pylist(), b.column(6).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(open_)], schema=schema)

    rows = known.select("node", "file", "at", "size", F.coalesce("root", "node").alias("root"), "shared", "spans")
    return rows.mapInArrow(run, "node long, file string, at long, size long, root long, open boolean")


def _verified_pairs(pairs: DataFrame, uri: str, least: int) -> DataFrame:
    """(node, lo, hi, other, other_lo, other_hi) in shingles; texts are read from the shared store."""
    schema = pa.schema([(k, pa.int64()) for k in ("node", "lo", "hi", "other", "other_lo", "other_hi")])

    def run(batches):
        text = _Texts(uri).read
        for b in (b.slice(at, 128) for b in batches for at in range(0, b.num_rows, 128)):
            out = []
            for p in b.to_pylist():
                meets = np.frombuffer(b"".join(p["meets"]), _MEET)
                w = np.stack([meets[k].astype(np.int64) for k in _MEET.names])
                w = distinct_windows(w)
                if not common_interval(w, least, ENOUGH):
                    continue
                # a common passage lies within the windows that have met
                i, j, k, m = int(w[1].min()), int(w[3].max()) + 1, int(w[4].min()), int(w[6].max()) + 1
                x, y = text(p["file"], p["at"] + i, j - i), text(p["hub_file"], p["hub_at"] + k, m - k)
                out += [(p["node"], lo + i, hi + i, p["hub"], s + k, e + k) for lo, hi, s, e in verified(x, y, least)]
            if out:
                yield batch(schema, **dict(zip(schema.names, map(list, zip(*out, strict=True)), strict=True)))

    return pairs.mapInArrow(run, "node long, lo long, hi long, other long, other_lo long, other_hi long")


_PAIR = ("node", "file", "at", "size", "hub", "hub_file", "hub_at", "hub_size", "meets")


def _spans(passages: DataFrame) -> DataFrame:
    """(node, lo, hi) in shingles, both sides of the passages; of those with one beginning the longest.

    Beginnings are bounded by the text, so a node that meets thousands has no more rows than others.
    """
    sides = passages.select("node", "lo", "hi").unionByName(passages.select(F.col("other").alias("node"), F.col("other_lo").alias("lo"), F.col("other_hi").alias("hi")))
    return sides.groupBy("node", "lo").agg(F.max("hi").alias("hi"))


def _islands(spans: DataFrame) -> DataFrame:
    """(node, lo, hi): spans of words that overlap or touch as one."""
    before = Window.partitionBy("node").orderBy("lo", "hi").rowsBetween(Window.unboundedPreceding, -1)
    upto = Window.partitionBy("node").orderBy("lo", "hi").rowsBetween(Window.unboundedPreceding, 0)
    marked = spans.withColumn("new", (F.col("lo") > F.coalesce(F.max("hi").over(before), F.lit(-1))).cast("int"))
    merged = marked.withColumn("island", F.sum("new").over(upto)).groupBy("node", "island").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    return merged.select("node", "lo", "hi")


def _candidates(meets: DataFrame) -> DataFrame:
    """(node, hub, meets) of the pairs that have met in ENOUGH functions."""
    return meets.groupBy("node", "hub").agg(F.collect_list("meets").alias("meets"), F.bit_or("fns").alias("fns")).where(f"bit_count(fns) >= {ENOUGH}").drop("fns")


def passage_spans(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(documents with their node, merged word spans of each node, links between nodes that share passages)."""
    spark, least = docs.sparkSession, min_words - WORDS + 1
    folder = workspace(spark, "substring")
    store = f"{folder}/store"
    rows = materialize(_document_rows(id_and_text(docs, id_col, text_col), least, store), f"{folder}/rows")
    held = rows.where("windows IS NOT NULL")
    own = materialize(held.select("node", "file", "at", "size", "windows", "shared").dropDuplicates(["node"]), f"{folder}/own")
    # verbatim stretches first: what they cover and link needs no comparison
    verbatim = materialize(_verbatim(own, store, least), f"{folder}/verbatim")
    exact = verbatim.select(F.col("node").alias("a"), F.explode("hubs").alias("b"))
    known = own.join(verbatim.select("node", "spans"), "node", "left").join(connected_components(exact), "node", "left")
    place = materialize(_open_nodes(known, least), f"{folder}/place")
    meets = _meetings(own.select("node", "windows"))
    pairs = materialize(_candidates(meets), f"{folder}/pairs")
    # the places are joined to the bare pairs, so that what the pairs have met with is shuffled once
    there = place.select(*[F.col(k).alias(f"hub_{k}") for k in ("file", "at", "size", "root", "open")], F.col("node").alias("hub"))
    bare = pairs.select("node", "hub").join(place, "node").join(there, "hub").where("root <> hub_root OR open OR hub_open")
    # few small rows are much work: dealt to all tasks, which adaptive execution would not do
    dealt = pairs.join(bare, ["node", "hub"]).select(*_PAIR).repartition(4 * shuffle_partitions(spark), "node", "hub")
    passages = materialize(_verified_pairs(dealt, store, least), f"{folder}/passages")
    stretch = verbatim.select("node", F.explode("spans").alias("s")).select("node", "s.lo", "s.hi")
    in_words = lambda spans: spans.unionByName(stretch).select("node", "lo", (F.col("hi") + WORDS - 1).alias("hi"))
    linked = lambda passages: passages.select(F.col("node").alias("a"), F.col("other").alias("b")).unionByName(exact).distinct()
    # second round: all other pairs of the groups that may add to what is known now
    covered = _islands(in_words(_spans(passages))).groupBy("node").agg(F.sort_array(F.collect_list(F.struct("lo", "hi"))).alias("spans"))
    so_far = own.join(covered, "node", "left").join(connected_components(linked(passages)), "node", "left").withColumn("root", F.coalesce("root", "node"))
    pairs = materialize(_candidates(_remaining(so_far, store, least)), f"{folder}/rest")
    spot = own.select("node", "file", "at", "size")
    there = spot.select(*[F.col(k).alias(f"hub_{k}") for k in ("file", "at", "size")], F.col("node").alias("hub"))
    bare = pairs.select("node", "hub").join(spot, "node").join(there, "hub")
    dealt = pairs.join(bare, ["node", "hub"]).select(*_PAIR).repartition(4 * shuffle_partitions(spark), "node", "hub")
    passages = passages.unionByName(materialize(_verified_pairs(dealt, store, least), f"{folder}/more"))
    links = linked(passages)
    spans = in_words(_spans(passages))
    # texts that occur in several rows are repeated as a whole
    whole = rows.where(f"n_words >= {min_words}").groupBy("node").agg(F.count(F.lit(1)).alias("k"), F.max("n_words").alias("hi")).where("k > 1")
    spans = spans.unionByName(whole.select("node", F.lit(0).cast("long").alias("lo"), "hi"))
    return rows.select("doc_id", "node", "n_words"), _islands(spans), links


def substring_dedup(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, repeated, n_spans, dup_words, spans ("from-to" in words, to exclusive) and class_id of every row."""
    rows, spans, links = passage_spans(docs, min_words, id_col, text_col)
    text = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("lo", "hi"))), lambda s: F.concat_ws("-", s["lo"].cast("string"), s["hi"].cast("string"))), ",")
    by_node = spans.groupBy("node").agg(F.count(F.lit(1)).alias("n_spans"), F.sum(F.col("hi") - F.col("lo")).alias("dup_words"), text.alias("spans"))
    labels = connected_components(links)
    named = rows.join(by_node, "node", "left").join(labels, "node", "left").withColumn("root", F.when(F.col("n_spans").isNotNull(), F.coalesce("root", "node")))
    named = materialize(named, workspace(docs.sparkSession, "substring-rows") + "/named")
    return least_of_group(named, "root", "doc_id", "least").select(
        "doc_id", "n_words", F.col("n_spans").isNotNull().alias("repeated"), F.coalesce("n_spans", F.lit(0)).cast("long").alias("n_spans"), F.coalesce("dup_words", F.lit(0)).cast("long").alias("dup_words"),
        F.coalesce("spans", F.lit("")).alias("spans"), F.coalesce("least", "doc_id").alias("class_id"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
