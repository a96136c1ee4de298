"""Near-duplicates, vectors, repeated substrings and page texts against brute force."""

import hashlib
import html
import re
import time

import numpy as np
import pytest

from absentia.llm import embeddings, graph, html_text, minhash, substrings

from .conftest import ODD


def groups(n, links):
    parent = list(range(n))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_components(spark):
    rng = np.random.default_rng(0)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, size=(220, 2))] + [(i, i + 1) for i in range(300, 380)] + [(400, i) for i in range(401, 460)]
    got = {r.node: r.component for r in graph.components(spark.createDataFrame(edges, "a long, b long").repartition(7), graph.Stashes(spark)).collect()}
    want = groups(460, edges)
    assert all(got.get(i, i) == want[i] for i in range(460))
    assert graph.components(spark.createDataFrame([], "a long, b long"), graph.Stashes(spark)).count() == 0


def shingles(text, n):
    w = re.findall("[^\x20\x09-\x0d]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())


@pytest.mark.parametrize("words,percent,cell", [(3, 85, 400_000), (5, 80, 400_000), (3, 85, 900)])
def test_near_duplicates(spark, documents, monkeypatch, words, percent, cell):
    monkeypatch.setattr(minhash, "CELL_GRAMS", cell)
    rng = np.random.default_rng(5)
    base = [" ".join(f"w{int(x)}" for x in rng.integers(0, 5000, size=int(n))) for n in rng.integers(2, 150, size=12)]
    docs = [(1000 + k, t) for k, t in enumerate(base)]
    for k in range(120):  # copies with a few changed words: a dense group at the threshold
        w = base[k % 3].split()
        for _ in range(int(rng.integers(0, 6))):
            w[int(rng.integers(len(w)))] = f"v{int(rng.integers(9))}"
        docs.append((k, " ".join(w)))
    docs += [(3000, base[3]), (3001, base[4]), (3001, base[5]), (3002, base[5] + " x"), (3003, base[4]), (3003, base[4]), (3004, base[6]), (3004, base[6])]  # ids with unlike or repeated texts
    docs += [(2000, base[0].upper()), (2001, None), (2002, ""), (2003, " \t"), (2004, "one"), (2005, "One"), (2006, "one two")]
    sets = [shingles(t, words) for _, t in docs]
    links = [(a, b) for a in range(len(docs)) for b in range(a) if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    root = groups(len(docs), links)
    least = {}
    for i, r in enumerate(root):
        least[r] = min(least.get(r, 1 << 60), docs[i][0])
    got = minhash.near_duplicates(documents(docs).repartition(5), words, percent, bands=28).collect()
    want = [(d, len(sets[i]), least[root[i]], least[root[i]] == d) for i, (d, _) in enumerate(docs)]
    assert sorted((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in got) == sorted(want)


def test_near_duplicates_odd(documents, odd):
    rows = minhash.near_duplicates(odd).collect()
    assert len(rows) == len(ODD) and {r.doc_id: r.component_id for r in rows}[5] == 4
    assert minhash.near_duplicates(documents([])).count() == 0


def test_vectors(spark):
    rng = np.random.default_rng(6)
    centres = rng.normal(size=(40, 16))
    rows = [(i, (centres[i % 40] + rng.normal(size=16) * (0.08 if i % 3 else 0.3)).astype(float).tolist(), i % 3) for i in range(700)]
    rows += [(1000 + i, rows[0][1], 0) for i in range(120)] + [(2000, None, 0), (2001, [0.0] * 16, 0), (2002, [float("nan")] * 16, 0), (2003, [1.0] * 15 + [None], 0), (2004, [float("inf")] + [1.0] * 15, 0), (2005, [2.0 * v for v in rows[1][1]], 0), (2006, [1e-300 * v for v in rows[1][1]], 0), (2007, [1.0] * 3, 0)]
    other = rng.normal(size=(30, 5))
    rows += [(3000 + i, v, 0) for i, v in enumerate([other[0].tolist(), (other[0] * 3).tolist(), *(other[i % 30] + rng.normal(size=5) * 0.05 for i in range(60))])]
    rows = [(i, None if v is None else [None if e is None else float(e) for e in v], k) for i, v, k in rows]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: r for r in embeddings.near_vectors(df.repartition(6), window=16).collect()}
    small = np.array([v for i, v, _ in rows if i >= 3000])
    small /= np.linalg.norm(small, axis=1, keepdims=True)
    links = (small @ small.T >= 0.95).sum(1) - 1
    assert [got[3000 + i].n_links for i in range(62)] == links.tolist() and got[3001].component_id == 3000
    rows = [r for r in rows if r[0] < 3000]
    got = {i: r for i, r in got.items() if i < 3000}
    good = [r for r in rows if r[1] is not None and len(r[1]) == 16 and None not in r[1] and np.isfinite(r[1]).all() and any(r[1])]
    x = np.array([r[1] for r in good])
    x /= np.abs(x).max(1, keepdims=True)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = x @ x.T >= 0.95
    np.fill_diagonal(near, False)
    ids = [r[0] for r in good]
    root = groups(len(ids), np.argwhere(np.triu(near)).tolist())
    least = {}
    for i, r in enumerate(root):
        least[r] = min(least.get(r, 1 << 60), ids[i])
    found = sum(got[i].n_links for i in ids)
    assert near.sum() * 0.97 <= found <= near.sum()
    assert np.mean([got[d].component_id == least[root[i]] for i, d in enumerate(ids)]) > 0.97
    assert all(got[r[0]].n_links == 0 and got[r[0]].kept for r in rows if r[0] not in set(ids))
    assert len(got) == len(rows) and embeddings.near_vectors(df.where("vec_id < 0")).count() == 0


def row_hashes(spark, rows):
    from pyspark.sql import functions as F

    return [r.h for r in spark.createDataFrame([(k, t) for k, (_, t) in enumerate(rows)], "k long, t string").select("k", F.xxhash64("t").alias("h")).orderBy("k").collect()]


def covered(spark, rows, length):
    """(n_bytes, n_removed, n_spans, kept_sha256) of each row; documents are ordered by id, then by the hash of their text."""
    hashes, seen, done = row_hashes(spark, rows), set(), {}
    for d, h, t in sorted({(-(1 << 63) if d is None else d, h, t) for (d, t), h in zip(rows, hashes)}, key=lambda r: r[:2]):
        raw = (t or "").encode()
        cov = np.zeros(len(raw), bool)
        for i in range(len(raw) - length + 1):
            w = raw[i : i + length]
            if w in seen:
                cov[i : i + length] = True
            else:
                seen.add(w)
        kept = bytes(b for b, c in zip(raw, cov) if not c)
        done[d, h] = (len(raw), int(cov.sum()), int((np.diff(np.r_[0, cov.astype(int)]) == 1).sum()), hashlib.sha256(kept).hexdigest())
    return sorted((-(1 << 63) if d is None else d, *done[-(1 << 63) if d is None else d, h]) for (d, _), h in zip(rows, hashes))


@pytest.mark.parametrize("runs", [20_000, 2])
def test_repeated_substrings(spark, documents, runs):
    rng = np.random.default_rng(7)
    text = lambda n: "".join(rng.choice(list("abc dé"), size=n))
    passage, line = text(160), text(101)
    docs = [(i, text(int(rng.integers(0, 250))) + (passage if i % 3 == 0 else "") + text(50) + (line if i % 4 == 0 else "") + text(int(rng.integers(0, 40)))) for i in range(60)]
    docs += [(100, docs[3][1]), (101, docs[3][1][20:180]), (102, "ab" * 300), (103, "ab" * 200), (104, None), (105, ""), (106, "z" * 99), (107, "z" * 100), (108, "z" * 101), (None, passage)]
    # rows of one id: equal texts, unlike texts that share a passage, unlike texts that share nothing
    one, two = text(150), text(130)
    docs += [(200, one), (201, one + "XX"), (201, two + "XX" + "y" * 80), (202, text(30) + line), (202, line + text(20)), (202, line + text(20)), (203, one), (203, one), (None, text(120)), (None, passage + text(9))]
    got = [(-(1 << 63) if r.doc_id is None else r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in substrings.remove_repeats(documents(docs).repartition(5), bucket_runs=runs).collect()]
    assert sorted(got) == covered(spark, docs, 100)


def test_repeated_rows_are_one_document(documents):
    rows = substrings.remove_repeats(documents([(1, "q" * 50 + "xy" * 80), (1, "q" * 50 + "xy" * 80)])).collect()
    assert len(rows) == 2 and rows[0] == rows[1]
    assert substrings.remove_repeats(documents([])).count() == 0


@pytest.mark.parametrize("cuts", [1, 40])
def test_equal_strings(cuts):
    rng = np.random.default_rng(8)
    raw = np.frombuffer(bytes(rng.choice(list(b"ab\0"), size=3000, p=[0.6, 0.35, 0.05])) + b"ab" * 300 + b"\0" * 200, np.uint8)
    bounds = np.unique(np.r_[rng.integers(0, len(raw), size=cuts - 1), len(raw)])
    ends = np.repeat(bounds, np.diff(np.r_[0, bounds]))
    for depth in (8, 24, 100):
        p = substrings.equal_strings(raw, ends, depth)
        seen = {}
        for i in range(len(raw)):
            if i + depth <= ends[i]:
                seen.setdefault(raw[i : i + depth].tobytes(), []).append(i)
            else:
                assert p[i] == -1
        numbers = [{int(p[i]) for i in where} for where in seen.values()]
        assert all(len(own) == 1 and (len(where) == 1) == (min(own) < 0) for own, where in zip(numbers, seen.values()))
        used = [min(own) for own in numbers if min(own) >= 0]
        assert len(used) == len(set(used))
        order = substrings.bucket_pointers(substrings._grams(raw, ends), ends, depth)
        for i, j in rng.integers(0, len(raw), size=(400, 2)):
            a, b = (raw[k : min(k + depth, ends[k])].tobytes().ljust(depth, b"\0") for k in (i, j))
            assert not a < b or order[i] < order[j]


def test_pages(spark):
    model = html_text.train_labeller()
    rng = np.random.default_rng(99)
    wrong = total = 0
    for _ in range(60):
        source, main = html_text.generated_page(rng)
        b = html_text.blocks(source)
        ok = model.label(html_text.vectors([b]))[0]
        total += len(b)
        wrong += sum(bool(o) != (x[0] in main) for o, x in zip(ok, b))
    assert wrong / total < 0.03
    rows = spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()
    got = html_text.main_texts([r.html for r in rows], model)

    def article(h):
        own = re.search("<article>(.*?)</article>", h, re.S)[1]
        parts = [" ".join(html.unescape(re.sub("<[^>]+>", "", x.replace("<br>", " "))).split()) for x in re.split("</?(?:p|h1)[^>]*>", own)]
        return "\n\n".join(p for p in parts if p)

    assert sum(article(r.html) == t for r, t in zip(rows, got)) >= 0.99 * len(rows)


def test_pages_odd(spark):
    rows = [(1, "u", None), (2, "u", ""), (3, "u", "just text &amp; more"), (4, "u", "<p>a<p>b<script>x<y</script"), (5, "u", "<div" * 500), (6, "u", "<article>" + "<p>word word word.</p>" * 3000)]
    got = {r.page_id: r for r in html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1].text == got[2].text == "" and got[6].text.count("\n\n") == 2999 and len(got) == 6
    assert parsed("<p>a&nbsp;b <b>c</b>\n d<br>e<!-- no --><p>f<style>p{}</style>g") == [("a b c d e", ("p",), 0.0), ("fg", ("p",), 0.0)]


def parsed(page):
    return [(t, () if p is None else p.words, share) for t, p, share in html_text.blocks(page)]


@pytest.mark.parametrize(
    "page,texts",
    [
        ("<p>sum <math><mi>x</mi><mo>+</mo></math> end</p>", ["sum x+ end"]),
        ("<p>a <svg viewBox='0 0 1 1'><path d='m 0'/><text>in</text></svg> b</p><p>c</p>", ["a in b", "c"]),
        ("<p don't>one two</p><p>it's three</p><p>four</p>", ["one two", "it's three", "four"]),
        ("<p title=\"a > b\" x='>'>one</p><p a=b'c>two</p><p 'q' = >three</p>", ["one", "two", "three"]),
        ("<a href=x\"y>one</a> 1 < 2 </3> <3 </> z<!--> w <!-- > --!>v", ["one 1 < 2 <3 z w v"]),
        ("<div>one<xmp><b>two</b></xmp>three</div>", ["one", "<b>two</b>", "three"]),
        ("<p>kept<p title='never ends><p>lost", ["kept"]),
        ("<script>a</scripty></script>b<style/>c</style>d", ["bd"]),
        ("<img alt='my class' class=big><p class='x y' id = z>t", ["t"]),
    ],
)
def test_tags(page, texts):
    assert [t for t, *_ in html_text.blocks(page)] == texts


def test_pages_of_many_open_tags_and_blocks():
    began = time.perf_counter()
    for page, n in (("<div>x" * 40_000, 40_000), ("<b>" * 40_000 + "<p>x</i>" * 4_000, 4_000), ("<div>" * 40_000 + "x</span></article>" * 4_000, 4_000)):
        assert len(html_text.blocks(page)) == n
    model = html_text.train_labeller()
    pages = [html_text.blocks("<p>word word.</p>" * n) for n in (30_000, *[3] * 63)]
    assert [len(x) for x in model.label(html_text.vectors(pages))] == [30_000, *[3] * 63]
    assert time.perf_counter() - began < 120
    rows = html_text.vectors(pages)[1:20]
    assert all((a == b).all() for a, b in zip(model.label(rows), model.label(rows, room=1)))


def test_gradients_of_the_block_labeller():
    rng = np.random.default_rng(4)
    x, mask = rng.normal(size=(5, 3, 4)), np.array([[1, 1, 1], [1, 1, 0], [1, 1, 0], [1, 0, 0], [1, 0, 0]], float)
    w, u, b, out = rng.normal(size=(4, 8)), rng.normal(size=(2, 8)), rng.normal(size=8), rng.normal(size=(5, 3, 2))
    loss = lambda: float((html_text._run(x, mask, w, u, b)[0].astype(float) * out).sum())
    steps = html_text._run(x, mask, w, u, b, trace=True)[1]
    for got, v in zip(html_text._back(x, w, u, steps, out), (w, u, b)):
        for k in rng.integers(0, v.size, size=8):
            kept = v.flat[k]
            v.flat[k] = kept + 1e-3
            up = loss()
            v.flat[k] = kept - 1e-3
            down, v.flat[k] = loss(), kept
            assert abs((up - down) / 2e-3 - got.flat[k]) < 2e-3 * max(1.0, abs(got.flat[k]))


@pytest.mark.parametrize("exact_rows", [65_536, 100])
def test_vectors_in_a_crowd(spark, exact_rows):
    """Links in a hot cluster (cosine 0.8) keep the recall, however the crowded vectors are found."""
    rng = np.random.default_rng(12)
    unit = lambda v: v / np.linalg.norm(v, axis=-1, keepdims=True)
    x = unit(rng.normal(size=(9000, 64)))
    axis = unit(rng.normal(size=64))
    side = unit(x[:6000] - np.outer(x[:6000] @ axis, axis))
    x[:6000] = np.sqrt(0.8) * axis + np.sqrt(0.2) * side
    for k in range(400):  # a partner at cosine 0.955
        a = x[k]
        off = rng.normal(size=64)
        x[1000 + k] = 0.955 * a + np.sqrt(1 - 0.955**2) * unit(off - (off @ a) * a)
    near = x @ x.T >= 0.95
    np.fill_diagonal(near, False)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {r.vec_id: r for r in embeddings.near_vectors(df.repartition(6), exact_rows=exact_rows).collect()}
    found = sum(got[i].n_links for i in range(len(x)))
    assert near.sum() >= 800 and near.sum() * 0.985 <= found <= near.sum()
    root = groups(len(x), np.argwhere(np.triu(near)).tolist())
    assert np.mean([got[i].component_id == root[i] for i in range(len(x))]) > 0.998
