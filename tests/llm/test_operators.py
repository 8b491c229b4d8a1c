import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest

from gridloom.llm import bpe, bpe_codec, decontamination, exact_dedup, html_extraction, jaccard_join, ngram_lm, quality_classifier, registry, substring_dedup, token_counts, warc

WORDS = re.compile(rb"[^\x20\x09-\x0D]+")


def tokens(text):
    return WORDS.findall((text or "").encode().lower())


def prose(n, seed):
    rng = random.Random(seed)
    return " ".join("".join(rng.choice("aeioustrnl") for _ in range(rng.randint(2, 7))) for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    base, other = prose(120, 1), prose(200, 2)
    changed = base.split()
    changed[60] = "changed"
    passage = prose(60, 3)
    return [
        (1, base), (2, base.upper()), (3, base), (3, base), (4, " ".join(changed)), (5, other), (6, prose(30, 4) + " " + passage + " " + prose(40, 5)), (7, prose(50, 6) + "\n" + passage),
        (8, None), (9, ""), (10, " \t\n "), (11, "one"), (12, "one two"), (None, "nothing known"), (13, "Don't  stop<|endoftext|> é 日本語 123 \n\n x"), (14, "a" * 3000), (15, prose(6000, 7)), (16, "wow " * 400),
    ]


@pytest.fixture(scope="module")
def docs(spark, rows):
    # extra columns, some with the names that operators use inside
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.selectExpr("doc_id", "text", "1 AS node", "'x' AS seed", "2L AS n", "'y' AS digest", "3 AS root", "true AS kept").cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], "doc_id long, text string, node int")


def by_id(df):
    out = defaultdict(list)
    for r in df.collect():
        out[r["doc_id"]].append(r)
    return out


def test_exact_dedup(docs, none, rows):
    got = by_id(exact_dedup.exact_dedup(docs))
    assert sum(map(len, got.values())) == len(rows)
    assert all(got[i][0]["keep_id"] == 3 and got[i][0]["group_size"] == 4 for i in (1, 2, 3))
    assert [r["kept"] for r in got[3]] == [True, True] and not got[1][0]["kept"]
    assert got[8][0]["keep_id"] == 9 and got[10][0]["group_size"] == 1 and got[None][0]["kept"]
    assert got[2][0]["text_sha256"] == hashlib.sha256(rows[0][1].lower().encode()).hexdigest()
    assert exact_dedup.exact_dedup(none).count() == 0
    assert sorted(r["doc_id"] or 0 for r in exact_dedup.drop_repeats(docs).select("doc_id").collect()) == sorted(i or 0 for i in (3, 3, 4, 5, 6, 7, 9, 10, 11, 12, 13, 14, 15, 16, None))


def test_exact_dedup_against_history(spark):
    old = spark.createDataFrame([(100, "A b"), (101, "a b"), (102, "c")], "doc_id long, text string")
    new = spark.createDataFrame([(1, "a B"), (2, "new"), (3, "NEW"), (4, "c")], "doc_id long, text string")
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"], r["member"]) for r in exact_dedup.exact_dedup(new, old).collect()}
    assert got == {1: (101, 3, False, True), 4: (102, 2, False, True), 2: (3, 2, False, False), 3: (3, 2, True, False)}


def test_minimal_perfect_hash_is_a_bijection():
    import numpy as np

    keys = np.random.default_rng(1).integers(0, 2**63, (5000, 2)).astype(np.uint64)
    mph = exact_dedup.MinimalPerfectHash.build(keys)
    assert sorted(mph.slots(keys).tolist()) == list(range(5000))
    assert len(exact_dedup.MinimalPerfectHash.build(keys[:0]).slots(keys[:3])) == 3


def test_tokens_match_the_library(docs, none, rows):
    from tokenizers import Tokenizer

    tool = Tokenizer.from_file(bpe.default_tokenizer_path())
    counts, coded = by_id(token_counts.token_counts(docs)), by_id(bpe_codec.encode_documents(docs))
    for i, text in rows:
        ids = tool.encode(text or "", add_special_tokens=False).ids
        assert {r["n_tokens"] for r in counts[i]} == {len(ids)} and counts[i][0]["n_bytes"] == len((text or "").encode())
        assert coded[i][0]["ids"] == ids and coded[i][0]["decoded"] == tool.decode(ids, skip_special_tokens=False)
    assert token_counts.token_counts(none).count() == 0 and bpe_codec.coded_digests(none).count() == 0


def _odd_texts(n, seed):
    rng = random.Random(seed)
    parts = ["'", "'s", "'re", "'ll", "'v", "'ve", " ", "  ", "\n", "\t", "\r\n", "\u00a0", "\u3000", "a", "the", "don", "t", "12", "3.", "!?", "\u00e9", "\u65e5\u672c", "\U0001f600", "<|endoftext|>", "<|end", "\u200b", "\x85", "\x1c", "_", "the "]
    return ["".join(rng.choice(parts) for _ in range(rng.randrange(60))) for _ in range(n)]


def _library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(bpe.default_tokenizer_path())


def test_state_maps_compose_at_any_cut(rows):
    tool, counter = _library(), token_counts.CountTransducer(bpe.load(bpe.read_spec()))
    texts = [t or "" for _, t in rows] + _odd_texts(600, 5)
    want = [len(tool.encode(t, add_special_tokens=False).ids) for t in texts]
    for chunk, look, block in ((1, 0, 40), (3, 2, 100), (7, 1, 1000), (token_counts.CHUNK, token_counts.LOOK, token_counts.BLOCK)):
        assert token_counts.count_texts(texts, counter, chunk, look, block) == want
    plain = [t for t in texts if "<|endoftext|>" not in t]
    assert [counter.run(t) for t in plain] == token_counts.count_texts(plain, counter)


def test_long_texts_without_white_space():
    rng = random.Random(9)
    tool, counter = _library(), token_counts.CountTransducer(bpe.load(bpe.read_spec()))
    coder = bpe_codec.SpeculativeBPE(counter.model)
    letters = "".join(rng.choice("abcdefgh") for _ in range(300_000))
    texts = [letters, "a" * 100_000, "the" * 50_000, "\u65e5\u672c" * 20_000, "ab 12 " * 400_000, " " * 50_000, "!" * 50_000]
    want = [tool.encode(t, add_special_tokens=False).ids for t in texts]
    assert token_counts.count_texts(texts, counter) == [len(w) for w in want]
    assert [ids for _, ids in coder.encode(texts)] == want
    assert len(counter.states) <= token_counts.KEPT_STATES + 2 * token_counts.BLOCK


def test_prefix_scan_gives_the_state_after_every_chunk():
    counter = token_counts.CountTransducer(bpe.load(bpe.read_spec()))
    text = "the quick brown fox's 12 jumps\n\n over it'll be " * 5
    symbols = np.frombuffer(text.encode("utf-32-le"), np.uint32).astype(np.int64)
    start = np.arange(0, len(symbols), 9)
    end = np.minimum(start + 9, len(symbols))
    maps = token_counts.chunk_maps(counter, symbols, start, end, np.zeros(len(start), np.int64), np.where(start == 0, 0, -1), look=2)
    after, tokens = maps.scan(np.zeros(len(start), np.int64))
    assert tokens.tolist() == [counter.run(text[: int(e)]) for e in end]
    state = ("start",)
    seen = {}
    for k, char in enumerate(text, 1):
        state, _ = counter.move(state, char)
        seen[k] = state
    assert [counter.states[int(s)] for s in after] == [seen[int(e)] for e in end]


def test_speculation_equals_exact_merging(rows):
    model = bpe.load(bpe.read_spec())
    tool = bpe_codec.SpeculativeBPE(model)
    rng = random.Random(4)
    junk = ["".join(rng.choice("aeiourstln") for _ in range(n)) for n in (150, 250, 1000, 5000)]
    words = [w for _, t in rows for w in bpe.WORD_PATTERN.findall(t or "")] + junk
    tool.learn(sorted(set(words)))
    assert all(tool.words[w] == [model.vocab_id[t] for t in model.merge(w.encode())] for w in set(words))
    assert 0 < tool.stats["failed"] < tool.stats["words"] == len(set(words))
    library = _library()
    odd = _odd_texts(300, 6)
    assert [ids for _, ids in tool.encode(odd)] == [library.encode(t, add_special_tokens=False).ids for t in odd]


def test_blocks_of_texts_are_put_together_from_kept_runs():
    import pyarrow as pa

    library, tool = _library(), bpe_codec.SpeculativeBPE(bpe.load(bpe.read_spec()))
    odd = ["", *_odd_texts(200, 8), "", "plain words, twice plain", " begins with a space", "<|endoftext|>", "a<|endoftext|> b", "\u00e9" * 400]
    for texts in (odd, [""], ["<|endoftext|>"], odd[::-1]):
        count, ids, written, spelled = tool.encode_block(pa.array(texts))
        want = [library.encode(t, add_special_tokens=False).ids for t in texts]
        assert count.tolist() == [len(w) for w in want] and ids.tolist() == [i for w in want for i in w]
        assert [bytes(x).decode() for x in written] == [",".join(map(str, w)) for w in want]
        assert [bytes(x) for x in spelled] == [t.encode() for t in texts]
    assert list(tool.encode([])) == []
    rng = random.Random(3)
    many = sorted({"".join(rng.choice("abcdefghij") for _ in range(7)) for _ in range(110_000)})
    before = tool.stats["words"]
    for _ in range(2):  # what 105,000 words or more took to learn is not thrown away
        assert len(many) > 105_000 and sum(len(i) for _, i in tool.encode([" " + " ".join(many)])) > 0
        tool.encode_block(pa.array(["short"]))
    assert tool.stats["words"] - before < len(many) + 10


def test_flat_hash_against_a_dictionary():
    from gridloom.llm.flat_hash import FlatHash

    rng = np.random.default_rng(1)
    keys = np.unique(rng.integers(0, 1 << 62, 5000))
    rng.shuffle(keys)
    table = FlatHash(keys[:100], np.arange(100))
    for lo in range(100, len(keys), 700):
        table.add(keys[lo : lo + 700], np.arange(lo, min(lo + 700, len(keys))))
    assert (table.get(keys) == np.arange(len(keys))).all() and (table.get(keys + 1)[~np.isin(keys + 1, keys)] == -1).all()


@pytest.mark.parametrize("order", [2, 3, 4])
def test_language_model_against_plain_counts(spark, docs, none, order):
    texts = [(i, t) for i, t in ((r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect())]
    train = docs.select("doc_id", "text").where("doc_id IS NULL OR doc_id <> 7")
    model = ngram_lm.KneserNey.train(train, order)
    seqs = [(i, [0] * (order - 1) + tokens(t) + [None]) for i, t in texts]
    uni, grams = Counter(), {order: Counter()}
    for i, ts in seqs:
        if i != 7:
            for j in range(order - 1, len(ts)):
                uni[ts[j]] += 1
                grams[order][tuple(ts[j - order + 1 : j + 1])] += 1
    for k in range(order - 1, 0, -1):
        grams[k] = Counter(g[1:] for g in grams[k + 1])
    total, kinds, d = Counter(), defaultdict(lambda: [0, 0, 0]), {}
    for k, found in grams.items():
        d[k] = (0, *ngram_lm._discounts([sum(x == j for x in found.values()) for j in (1, 2, 3, 4)]))
        for g, n in found.items():
            total[g[:-1]] += n
            kinds[g[:-1]][min(n, 3) - 1] += 1

    def p(context, w):
        k, low = len(context) + 1, p(context[1:], w) if context else 1 / (len(uni) + 1)
        if not total[context]:
            return low
        n = grams[k][(*context, w)]
        return max(n - d[k][min(n, 3)], 0) / total[context] + sum(d[k][j + 1] * kinds[context][j] for j in range(3)) / total[context] * low

    for context in ((0,) * (order - 1), (*[0] * (order - 2), b"one")):
        assert math.isclose(sum(p(context, w) for w in uni) + p(context, b"?unknown?"), 1)
    got = by_id(model.score(docs.select("doc_id", "text")))
    for i, ts in seqs:
        real = range(order - 1, len(ts))
        want = sum(math.log10(p(tuple(ts[j - order + 1 : j]), ts[j])) for j in real)
        assert any(math.isclose(r["score"], want, rel_tol=1e-9) for r in got[i]), i
        base = sum(math.log10((uni[ts[j]] + 1) / (sum(uni.values()) + len(uni) + 1)) for j in real)
        assert any(math.isclose(r["base_score"], base, rel_tol=1e-9) and r["n_known"] == sum(uni[ts[j]] > 0 for j in real) for r in got[i]), i
        assert got[i][0]["n_tokens"] == len(real)
    empty = ngram_lm.KneserNey.train(none.select("doc_id", "text"), order)
    assert empty.score(docs.select("doc_id", "text")).where("score <> 0").count() == 0
    with pytest.raises(ValueError):
        ngram_lm.KneserNey.train(train, 1)


def test_language_model_deals_words_of_a_large_share(spark):
    rows = [(i, " ".join(["the"] * (i % 40) + [f"w{i % 13}", "the", "of", f"v{i % 7}"])) for i in range(400)]
    texts = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    vocabulary = ngram_lm.Vocabulary.build(texts.select("text"), ngram_lm.workspace(spark, "words"), 4, 3)
    hot = vocabulary.hot
    assert len(hot) == 1 and vocabulary.words == sum(len(t.split()) for _, t in rows)
    found = vocabulary.lookup(ngram_lm.column_words(pa.array(["the of w3 nowhere"])).__next__()[1], ngram_lm.SharedFiles(vocabulary.uri), {})
    assert found[0][0] == hot[0] and found[0][3] == ngram_lm.UNKNOWN and found[1].tolist() == [sum(t.split().count(w) for _, t in rows) for w in ("the", "of", "w3", "nowhere")]
    words = np.arange(3000, dtype=np.uint64).reshape(3, 1000) * np.uint64(0x9E3779B97F4A7C15)
    words[1] = hot[0]
    assert len(np.unique(ngram_lm._keys(words, 6, hot) >> np.uint64(58))) > 32 and len(np.unique(ngram_lm._keys(words, 6, hot[:0]) >> np.uint64(58))) == 1
    fields = np.random.default_rng(3).integers(0, 1 << 40, (5, 1000))
    fields[2:] %= 3
    back = ngram_lm._decode(ngram_lm._encode(words, fields))
    assert sorted(zip(*np.concatenate([x.astype(object) for x in back]).tolist(), strict=True)) == sorted(zip(*np.concatenate([words.astype(object), fields.astype(object)]).tolist(), strict=True))
    table, place = ngram_lm._distinct_columns(np.tile(fields[:, :50], 20))
    assert (table[:, place] == np.tile(fields[:, :50], 20)).all()


def test_jaccard_components(docs, none, rows):
    got = by_id(jaccard_join.jaccard_components(docs))
    sets = {}
    for k, (i, t) in enumerate(rows):
        w = tokens(t)
        sets[k] = {tuple(w[j : j + 3]) for j in range(len(w) - 2)} if len(w) >= 3 else {tuple(w)} if w else set()
    group = {k: k for k in sets}
    for a in sets:
        for b in sets:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 90 * len(sets[a] | sets[b]):
                old, new = group[a], group[b]
                group = {k: new if g == old else g for k, g in group.items()}
    for k, (i, _) in enumerate(rows):
        ids = [rows[j][0] for j in sets if group[j] == group[k] and rows[j][0] is not None]
        want = min(ids) if sets[k] and ids else i
        assert any(r["component_id"] == want and r["n_shingles"] == len(sets[k]) for r in got[i]), i
    assert jaccard_join.jaccard_components(none).count() == 0


def test_jaccard_cross_component_round(spark):
    base = [f"w{i}" for i in range(300)]
    rng = random.Random(3)
    rows = []
    for i in range(60):
        w = list(base)
        for _ in range(rng.choice([1, 3, 5, 7])):
            w[rng.randrange(300)] = f"x{rng.randrange(10)}"
        rows.append((i, " ".join(w)))
    got = {r["doc_id"]: r["component_id"] for r in jaccard_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    sets = [{tuple(t.split()[j : j + 3]) for j in range(298)} for _, t in rows]
    label = list(range(60))
    for _ in range(60):
        for a in range(60):
            for b in range(60):
                if 100 * len(sets[a] & sets[b]) >= 90 * len(sets[a] | sets[b]):
                    label[a] = label[b] = min(label[a], label[b])
    assert [got[i] for i in range(60)] == label


def test_decontamination(spark, none):
    item = prose(30, 50)
    w = item.split()
    two = list(w)
    two[5], two[11] = "zzz", "yyy"
    many = [x if k % 3 else "q" for k, x in enumerate(w)]
    bench = spark.createDataFrame([(1, item), (2, None), (3, ""), (4, "the cat"), (5, "six words stand in a row"), (6, item)], "item_id long, text string")
    docs = spark.createDataFrame(
        [(1, prose(40, 51) + " " + item.upper()), (2, " ".join(two[:13])), (3, " ".join(many)), (4, prose(500, 52)), (5, None), (6, "the cat"), (7, "now six words stand in a row here"), (8, "six words stand in no row"), (8, ""), (None, item)],
        "doc_id long, text string",
    )
    got = {r["doc_id"]: r["items"] for r in decontamination.contamination(docs, bench).collect()}
    assert got == {1: [1, 6], 2: [1, 6], 7: [5], None: [1, 6]}
    assert {r["doc_id"] for r in decontamination.decontaminate(docs, bench).collect()} == {3, 4, 5, 6, 8}
    assert decontamination.contamination(docs, bench.limit(0)).count() == 0 and decontamination.contamination(none, bench).count() == 0


def test_substring_dedup(docs, none, rows):
    got = by_id(substring_dedup.substring_dedup(docs))
    assert {i for i, r in got.items() if r[0]["repeated"]} == {1, 2, 3, 4, 6, 7}
    lo, hi = map(int, got[6][0]["spans"].split("-"))
    assert (lo, hi) == (30, 90) and got[7][0]["spans"] == "50-110"
    assert got[6][0]["class_id"] == got[7][0]["class_id"] == 6
    assert substring_dedup.substring_dedup(none).count() == 0


def test_substring_dedup_among_frequent_lines(spark):
    # documents mixed from few lines; hashing decides the neighbours in every group, brute force the result
    rng, lines = random.Random(11), [prose(12, 700 + i) for i in range(5)]
    rows = [(i, "\n".join(rng.choice(lines) for _ in range(rng.randint(5, 7)))) for i in range(200)]
    words = {i: t.split() for i, t in rows}
    grams = {i: {tuple(w[k : k + 50]) for k in range(len(w) - 49)} for i, w in words.items()}
    got = {r["doc_id"]: r for r in substring_dedup.substring_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, w in words.items():
        others = set().union(*(g for j, g in grams.items() if j != i))
        verbatim = {k + x for k in range(len(w) - 49) if tuple(w[k : k + 50]) in others for x in range(50)}
        spans = [tuple(map(int, s.split("-"))) for s in got[i]["spans"].split(",") if s]
        assert verbatim <= {x for lo, hi in spans for x in range(lo, hi)}, i
    assert all(got[i]["class_id"] == got[j]["class_id"] for i in grams for j in grams if i < j and grams[i] & grams[j])


def test_recall_of_near_copies_among_frequent_lines(spark):
    # pairs of documents share a passage with one word substituted; all texts also hold lines that many have
    rng, lines = random.Random(12), [prose(12, 800 + i) for i in range(6)]
    rows, twins = [], []
    for k in range(60):
        passage = prose(rng.randint(70, 90), 5000 + k).split()
        copy = list(passage)
        copy[rng.randrange(len(copy))] = "substituted"
        for part in (passage, copy):
            around = [" ".join(rng.choice(lines) for _ in range(2)) for _ in range(2)]
            rows.append((len(rows), f"{prose(30, 9000 + len(rows))} {around[0]} {' '.join(part)} {around[1]}"))
        twins.append((len(rows) - 2, len(rows) - 1, len(passage)))
    rows += [(1000 + i, prose(150, 20_000 + i)) for i in range(40)]
    got = {r["doc_id"]: r for r in substring_dedup.substring_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    found = sum(got[a]["class_id"] == got[b]["class_id"] and min(got[a]["dup_words"], got[b]["dup_words"]) >= 50 for a, b, _ in twins)
    assert found >= 0.9 * len(twins)
    assert not any(got[1000 + i]["repeated"] for i in range(40))


def test_substring_dedup_compares_all_members_of_a_group(spark):
    # near copies among texts that share their minima with many; brute force over all windows gives the result
    rng, sd, least = random.Random(21), substring_dedup, substring_dedup.MIN_WORDS - substring_dedup.WORDS + 1
    lines, rows = [prose(9, 31_000 + i).split() for i in range(9)], []
    for i in range(90):
        w = [x for line in rng.sample(lines, 7) for x in line] if i % 3 else [x for line in lines for x in line]
        for _ in range(2):
            w[rng.randrange(len(w))] = f"own{i}"
        rows.append((i, " ".join(w)))
    shingles = [s for _, _, every in sd._texts(pa.array([t for _, t in rows])) for s in every]
    windows = {}
    for i, s in enumerate(shingles):
        at = np.flatnonzero([sum(v in o for o in map(set, shingles)) > 1 for v in s.tolist()])
        for lo, hi in sd._stretches_at(at, least, sd.GAP):
            for fn, seed in enumerate(sd._SEEDS):
                values = sd.mix(s[lo:hi] ^ seed)
                for l, c, r in sd.trimmed(at, np.array(sd.compact_windows(values, least), np.int64).reshape(-1, 3) + lo, least).tolist():
                    windows.setdefault((fn, int(values[c - lo])), []).append((i, l, c, r))
    met = {}
    for (fn, _), members in windows.items():
        for i, *x in members:
            for j, *y in members:
                if i < j:
                    met.setdefault((i, j), []).append((fn, *x, *y))
    spans, links = {i: set() for i in range(90)}, []
    for (i, j), pair in met.items():
        if len({p[0] for p in pair}) < sd.ENOUGH or not sd.common_interval(pair, least, sd.ENOUGH):
            continue
        l, r, hl, hr = min(p[1] for p in pair), max(p[3] for p in pair) + 1, min(p[4] for p in pair), max(p[6] for p in pair) + 1
        for lo, hi, s, e in sd.verified(shingles[i][l:r], shingles[j][hl:hr], least):
            spans[i] |= set(range(lo + l, hi + l + sd.WORDS - 1))
            spans[j] |= set(range(s + hl, e + hl + sd.WORDS - 1))
            links.append((i, j))
    got = {r["doc_id"]: r for r in sd.substring_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    found = {i: {x for s in r["spans"].split(",") if s for x in range(*map(int, s.split("-")))} for i, r in got.items()}
    assert sum(map(len, spans.values())) > 1000 and all(spans[i] <= found[i] for i in spans)
    assert all(got[i]["class_id"] == got[j]["class_id"] for i, j in links)


def test_gaining_pairs_leave_out_none_that_gains():
    rng, sd, seen = np.random.default_rng(8), substring_dedup, 0
    for k in range(60):
        base = rng.integers(0, 60 if k % 3 == 0 else 10**9, 120).astype(np.uint64)
        texts, centre = [], []
        for _ in range(12):
            lo, hi = rng.integers(0, 40), rng.integers(80, 121)
            t = base[lo:hi].copy()
            t[rng.random(len(t)) < rng.choice([0.02, 0.1, 0.3])] = rng.integers(10**10, 10**11)
            t[60 - lo] = base[60]
            texts.append(t)
            centre.append(60 - lo)
        known = [(0, int(rng.integers(0, len(t) + 1))) if rng.random() < 0.7 else (0, len(t)) for t in texts]
        root, node = rng.integers(0, 2, 12), np.arange(12)
        pairs = {frozenset(p) for p in sd.gaining_pairs(texts, np.array(centre), known, root, node, 20).tolist()}
        for i in range(12):
            for j in range(i + 1, 12):
                for lo, hi, s, e in sd.verified(texts[i], texts[j], 20):
                    around = lo <= centre[i] < hi and s <= centre[j] < e
                    more = not (known[i][0] <= lo and hi <= known[i][1]) or not (known[j][0] <= s and e <= known[j][1])
                    if around and (more or root[i] != root[j]):
                        seen += 1
                        assert frozenset((i, j)) in pairs
    assert seen > 200


def test_enough_minima_of_near_copies():
    n, k = substring_dedup.HASHES, substring_dedup.ENOUGH
    missed = sum(math.comb(n, i) * 0.8**i * 0.2 ** (n - i) for i in range(k))
    assert missed < 1e-4


def test_common_interval_of_any_functions():
    pair = [(0, 0, 30, 99, 0, 30, 99), (1, 0, 50, 99, 0, 50, 99)]
    assert substring_dedup.common_interval(pair, 46, 2)
    # a third function, whose hub window is cut at a substituted word, takes nothing away
    assert substring_dedup.common_interval([*pair, (2, 0, 40, 99, 25, 40, 60)], 46, 2)
    assert not substring_dedup.common_interval([pair[0], (2, 0, 40, 99, 25, 40, 60)], 46, 2)


def test_substring_dedup_keeps_windows_apart_and_verifies_by_sets():
    # function 0 at place 3 and function 1 at place 0, all else equal
    pair = np.array([(0, 3, 20, 60, 3, 20, 60), (1, 0, 20, 60, 3, 20, 60)], np.int64).T
    assert substring_dedup.distinct_windows(np.concatenate([pair, pair], axis=1)).shape[1] == 2
    # passages against their definition, with and without shingles that occur twice
    rng, found = np.random.default_rng(5), 0
    for k in range(200):
        a = rng.integers(0, 30 if k % 2 else 10**9, rng.integers(0, 200)).astype(np.uint64)
        cut = rng.integers(0, len(a) + 1)
        b = np.concatenate([a[cut:], a[:cut]])
        b[rng.random(len(b)) < 0.04] = 10**10
        for lo, hi, s, e in substring_dedup.verified(a, b, 20):
            x, y = set(a[lo:hi].tolist()), set(b[s:e].tolist())
            assert hi - lo >= 20 and e - s >= 20 and 100 * len(x & y) >= 80 * len(x | y)
            found += 1
    assert found > 100



def test_compact_windows_cover_every_subsequence():
    import numpy as np

    values = np.random.default_rng(5).integers(0, 40, 60)
    windows = substring_dedup.compact_windows(values, 5)
    for i in range(60):
        for j in range(i + 4, 60):
            held = [c for lo, c, hi in windows if lo <= i <= c <= j <= hi]
            assert held and all(values[c] == values[i : j + 1].min() for c in held)


def test_html_extraction(spark):
    page = """<html><head><title>T</title><script>var a="<p>no</p>";</script></head><body><div class="menu"><a href=/>Home</a></div><div class="cookie-notice">We use cookies.</div>
    <div id="main"><h1>Head &amp; line</h1><p>First   part, with <a href=y>a link</a> and&nbsp;more.<p>Second &lt;b&gt; part &#233;.</div><div class="comments"><p>Nice post, thanks, I liked it.</p></div><form><p>Name</p></form><footer>end</footer></body></html>"""
    df = spark.createDataFrame([(1, "u", page), (2, None, None), (3, "v", ""), (4, "w", "<p>open <b>bold"), (5, "x", "plain text"), (None, "y", "<nav>only</nav>"), (6, "z", "<" * 2000)], "page_id long, url string, html string")
    got = {r["page_id"]: r for r in html_extraction.extract_pages(df.selectExpr("*", "1 AS text")).collect()}
    assert got[1]["text"] == "Head & line\nFirst part, with a link and more.\nSecond <b> part é."
    assert got[2]["text"] == got[3]["text"] == got[None]["text"] == "" and got[4]["text"] == "open bold" and got[5]["text"] == "plain text"
    assert got[1]["n_chars"] == len(got[1]["text"])


def test_warc_round_trip(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a/x", "<title>T</title><p>Hello &amp; <a href='/l'>l</a></p>"), (2, None, None), (2, None, None)], "page_id long, url string, html string")
    source = warc.responses(pages)
    both = warc.derivatives(source)
    sources = {r["record_id"]: r for r in source.collect()}
    for r in both.collect():
        origin = sources[r["refers_to"]]
        assert r["block_digest"] == warc.digest(bytes(r["block"])) and r["headers"]["WARC-Refers-To"] == origin["record_id"]
        assert r["target_uri"] == origin["target_uri"] and r["headers"]["Content-Length"] == str(len(r["block"]))
    texts = {r["source_key"]: bytes(r["block"]).decode() for r in both.where("warc_type = 'conversion'").collect()}
    assert texts == {1: "T\nHello & l", 2: ""}
    assert sum(r["records"] for r in warc.write_warc(source.unionByName(both), f"file://{tmp_path}/w").collect()) == 9
    back = warc.read_warc(spark, f"{tmp_path}/w/*.warc.gz")
    want = sorted((r["record_id"], bytes(r["block"])) for r in source.unionByName(both).collect())
    assert sorted((r["record_id"], bytes(r["block"])) for r in back.collect()) == want
    assert warc.derivatives(back).count() == 6


def test_quality_classifier(spark, docs, none):
    rng = random.Random(9)
    rows, labels = [], []
    for i in range(600):
        grade = rng.choice([0, 1, 2, 2, 2])
        w = prose(60, 1000 + i).split()
        if grade == 0:
            w = [x.upper() + "!!" for x in w]
        if grade == 1:
            w[5] = w[20] = "nastyword"
        rows.append((i, " ".join(w)))
        labels.append((i, int(grade > 0), int(grade == 1)))
    texts, known = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([*labels, (None, 1, 0), (5, None, None)], "doc_id long, quality int, toxic int")
    model = quality_classifier.train(texts, known.where("doc_id < 400 OR doc_id IS NULL"))
    assert (model.thresholds[1:] >= model.thresholds[:-1]).all()
    graded = {r["doc_id"]: r for r in quality_classifier.grade_documents(texts, model).collect()}
    right = [graded[i]["keep"] == (q == 1 and t == 0) for i, q, t in labels if i >= 400]
    assert sum(right) / len(right) > 0.9  # 400 fitted rows; the largest grade alone is 0.6
    assert quality_classifier.grade_documents(docs, model).count() == docs.count()
    nothing = quality_classifier.train(texts, known.limit(0))
    assert quality_classifier.grade_documents(docs, nothing).where("NOT keep").count() == 0
    assert quality_classifier.select_documents(none, nothing).count() == 0


def test_registry_names():
    assert sorted(int(re.match(r"op(\d+)_", n)[1]) for n in registry.queries()) == list(range(1, 11))
    assert set(registry.oracle_sql()) <= set(registry.queries())
