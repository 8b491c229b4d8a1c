"""Operators held against independent plain versions: other readers, other fits, tables without rows."""

import email.parser
import gzip
import random
import re
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa

from gridloom.llm import html_extraction, quality_classifier, textkernel, warc

WORDS = re.compile(rb"[^\x20\x09-\x0D]+")
PAGES = "page_id long, url string, html string"


def test_words_of_texts_over_many_slices():
    rng = random.Random(3)
    known = ["".join(rng.choice("abcdeXYZé日") for _ in range(rng.randint(1, 9))) for _ in range(50)]
    long = "".join(rng.choice(known) + rng.choice([" ", "\n", "  ", "\t"]) for _ in range(150_000))
    texts = ["", "One two", "q" * (textkernel._SLICE * 2 + 5), long, " " * (textkernel._SLICE + 3), "two ONE"]
    want = [WORDS.findall(re.sub(rb"[A-Z]", lambda m: m[0].lower(), t.encode())) for t in texts]
    ids, sizes = [], []
    for _, hashes, counts in textkernel.column_words(pa.array(texts)):
        ids += hashes.tolist()
        sizes += counts.tolist()
    assert sizes == [len(w) for w in want]
    flat = [w for ws in want for w in ws]
    assert len(set(zip(flat, ids, strict=True))) == len(set(flat)) == len(set(ids))


def test_ordinal_fit_reaches_the_likelihood_of_a_plain_fit():
    """In 400 passes. The operator's default of 10 stops early: 0.738 on these data, 0.700 at the optimum, 1.081 by chance."""
    rng = np.random.default_rng(5)
    n, d = 3000, 12
    x = rng.random((n, d)) < 0.4
    score = x @ rng.normal(0, 2.0, d)
    noise = np.log(1 / rng.random(n) - 1)
    grades = np.digitize(score + noise, np.quantile(score, [0.3, 0.6]))
    sizes = x.sum(axis=1)
    model = quality_classifier.OrdinalModel.fit(np.nonzero(x)[1], sizes, grades, epochs=400)

    def loss(w, t):
        above = 1 / (1 + np.exp(t[None, :] - (x @ w)[:, None]))
        p = np.concatenate([np.ones((n, 1)), above], axis=1) - np.concatenate([above, np.zeros((n, 1))], axis=1)
        return -np.log(np.maximum(p[np.arange(n), grades], 1e-12)).mean()

    # plain descent on the whole data, slopes by differences; the second threshold lies a distance above the first
    at, step = np.zeros(d + 2), 2.0
    f = lambda v: loss(v[:d], np.array([v[d], v[d] + np.exp(v[d + 1])]))
    best = f(at)
    for _ in range(400):
        slope = np.array([(f(at + 1e-4 * e) - f(at - 1e-4 * e)) / 2e-4 for e in np.eye(d + 2)])
        while step > 1e-4 and f(at - step * slope) > best:
            step /= 2
        at, step = at - step * slope, step * 1.5
        best = f(at)
    own = loss(model.weights[:d].astype(float), model.thresholds)
    chance = -np.log(np.bincount(grades) / n)[grades].mean()
    assert own < best + 0.01 * (chance - best)
    tails = model.tails(x @ model.weights[:d].astype(float))
    assert (tails[:, 0] >= tails[:, 1]).all()


def records_of(data: bytes):
    """(headers, block) by the standard library's header parser and the stated lengths alone."""
    while data:
        version, _, rest = data.partition(b"\r\n")
        assert version == b"WARC/1.1"
        head, _, rest = rest.partition(b"\r\n\r\n")
        headers = email.parser.BytesParser().parsebytes(head + b"\r\n\r\n")
        size = int(headers["Content-Length"])
        yield headers, rest[:size]
        assert rest[size : size + 4] == b"\r\n\r\n"
        data = rest[size + 4 :]


def test_warc_files_by_another_reader(spark, tmp_path):
    rows = [(1, "http://a/b", "<title>A</title><p>text WARC/1.1 \r\n\r\n more</p>"), (2, "http://a/\r\nWARC-Type: x", None), (3, None, "<p>é 日本</p>" * 2000)]
    source = warc.responses(spark.createDataFrame(rows, PAGES))
    written = warc.write_warc(source.unionByName(warc.derivatives(source)), f"file://{tmp_path}/w").collect()
    found = []
    for r in written:
        got = list(records_of(gzip.decompress((tmp_path / "w" / r["file"]).read_bytes())))
        assert len(got) == r["records"]
        found += got
    kinds = [h["WARC-Type"] for h, _ in found]
    assert sorted(kinds) == ["conversion"] * 3 + ["metadata"] * 3 + ["response"] * 3
    ids = {h["WARC-Record-ID"] for h, _ in found if h["WARC-Type"] == "response"}
    assert len(ids) == 3 and all(h["WARC-Refers-To"] in ids for h, _ in found if h["WARC-Type"] != "response")
    assert all(h["WARC-Block-Digest"] == warc.digest(b) for h, b in found)


class Text(HTMLParser):
    def __init__(self):
        super().__init__()
        self.parts = []

    def handle_data(self, data):
        self.parts.append(data)


def test_extraction_of_a_long_page_keeps_all_of_its_article():
    rng = random.Random(8)
    words = ["alpha", "beta,", "gamma &amp; delta", "&eacute;t&eacute;", "5 &lt; 6", "<b>bold</b>", "<i>it</i>", "x&#39;s"]
    body = "".join(f"<p>{' '.join(rng.choice(words) for _ in range(60))}</p>\n" for _ in range(3000))
    page = f"<html><body><nav><a href=/>Home</a> <a href=/x>Other</a></nav><article>{body}</article><footer>all rights</footer></body></html>"
    got = html_extraction.extract(page)
    plain = Text()
    plain.feed(body)
    assert got.count("\n") == 2999
    assert got.split() == "".join(plain.parts).split()


def test_tables_without_rows(spark, tmp_path):
    pages = spark.createDataFrame([], PAGES)
    assert html_extraction.extract_pages(pages).count() == 0
    source = warc.responses(pages)
    assert source.count() == warc.derivatives(source).count() == warc.write_warc(source, f"file://{tmp_path}/none").count() == 0
    docs, labels = spark.createDataFrame([], "doc_id long, text string"), spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert quality_classifier.grade_documents(docs, quality_classifier.train(docs, labels)).count() == 0
