"""op1, op3, op4, op8, op9, op10 and the pipeline: exact round trips, brute force, held-out accuracy, edge cases."""

import itertools
import math
import random
import re
from collections import Counter, defaultdict
from html import unescape

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from nearorder.llm import decontamination, html_text, segmentation, simhash, site_quality, toxicity
from nearorder.llm.components import connected_components

corpus_pipeline = pytest.importorskip("corpus_pipeline")

ODD = [(1, "plain words here"), (1, "plain words here"), (2, None), (None, "no id at all"), (3, ""), (4, " \t\n "), (5, "ab" * 20000), (6, "a▁b  c\n\n😀 \u0301x\x00y")]


def documents(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", 1, "z") for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, ids string")


# SentencePiece


@pytest.fixture(scope="module")
def model():
    return segmentation.read_model(segmentation.model_path())


def test_round_trip_and_repeatable(spark, sf, model):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    one = segmentation.encode_documents(docs, model)
    assert one.filter("not lossless").isEmpty()
    two = segmentation.encode_documents(docs.repartition(7), model)
    assert one.exceptAll(two).isEmpty() and one.count() == two.count()
    back = segmentation.decode_documents(one, model)
    assert back.exceptAll(docs.select("doc_id", "text")).isEmpty()


def test_encode_edges(spark, model):
    got = segmentation.encode_documents(documents(spark, ODD), model).collect()
    assert all(r.lossless for r in got)
    ids = defaultdict(list)
    for r in got:
        ids[r.doc_id].append(r.ids)
    assert ids[2] == [None] and ids[3] == [[]] and ids[1][0] == ids[1][1]
    assert segmentation.encode_documents(documents(spark, ODD).limit(0), model).count() == 0


def test_draws_follow_the_lattice(model):
    pieces = {p: i for i, p in enumerate(model.pieces) if p}
    lattice = segmentation.Lattice(model)

    def paths(text):
        if not text:
            return {(): 0.0}
        out = {}
        for k in range(1, len(text) + 1):
            if text[:k] in pieces:
                for tail, w in paths(text[k:]).items():
                    out[(pieces[text[:k]], *tail)] = w + model.weights[pieces[text[:k]]]
        return out

    for unit in (" these", "thing", " to"):
        weights = {p: math.exp(w) for p, w in paths(unit).items()}
        total, n = sum(weights.values()), 40000
        ids, sizes = lattice.sample(lattice.numbers([unit] * n), np.full(n, 5, np.uint64), np.arange(n))
        ends = np.cumsum(sizes)
        seen = Counter(tuple(ids[e - s : e].tolist()) for e, s in zip(ends, sizes, strict=True))
        assert set(seen) <= set(weights)
        assert all(abs(seen[p] / n - w / total) < 0.012 for p, w in weights.items())


def test_shares_depend_on_the_unit_alone(model):
    units = [" word", " these", "thing", " to", " reproducible", "ßx", "a" * 40]
    together, alone = segmentation.Lattice(model), {}
    together.numbers([f" {a}{b}" for a in "abcdefgh" for b in units] + units)
    for u in units:
        single = segmentation.Lattice(model)
        single.numbers([u])
        at = together.base[together.number[u]]
        first = together.first[at + 1 : at + 1 + len(u)]
        n = len(single.share[: single.arcs])
        begin = int(first.min())
        alone[u] = single.share[:n].tolist()
        # arcs of a unit are neighbours in either lattice
        assert together.share[begin : begin + n].tolist() == alone[u]
        assert together.code[begin : begin + n].tolist() == single.code[:n].tolist()


def test_best_ids_are_those_of_the_model(model):
    """Our pieces are the model's: decoding by the library gives the same text."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=segmentation.model_path())
    text = "Some words, 42 numbers and über-long names"
    ids, _ = segmentation.encode(segmentation.Lattice(model), [text], [1])
    assert sp.decode(ids.tolist()) == text


# decontamination


def test_decontamination_substitutions():
    rnd = random.Random(5)
    words = [f"w{k}" for k in range(400)]
    items = [(k, " ".join(rnd.choice(words) for _ in range(30))) for k in range(40)]
    seeds = decontamination.build_seeds(items)
    known = decontamination.Words(seeds.vocabulary)
    for changed in (0, 1, 2, 3):
        for k, text in items:
            ws = text.split()
            for at in rnd.sample(range(30), changed):
                ws[at] = "other"
            found = {seeds.ids[i] for _, i, _ in decontamination.overlaps(["before " * 20 + " ".join(ws).upper() + ". after" * 9], seeds, known)}
            assert k in found
    assert not list(decontamination.overlaps([" ".join(rnd.choice(words) for _ in range(5000))], seeds, known))


@pytest.mark.parametrize("n", [*range(5, 17), 18])
def test_decontamination_finds_all_copies_of_short_items(n):
    """Every placement of as many replaced words as the rule allows."""
    words = [f"w{k}" for k in range(n)]
    seeds = decontamination.build_seeds([(0, "some other item of the benchmark with many words of its own"), (7, " ".join(words))])
    known = decontamination.Words(seeds.vocabulary)
    least = min(decontamination.LEAST, math.ceil(decontamination.SHARE * n))
    changed = min(n - least, n // 5)
    places = list(itertools.combinations(range(n), changed))
    texts = ["x " * 20 + " ".join("other" if k in at else w for k, w in enumerate(words)) + " y" * 20 for at in places]
    found = {d: got for d, i, got in decontamination.overlaps(texts, seeds, known) if seeds.ids[i] == 7}
    assert len(found) == len(places)
    for d, (first, length, hits) in found.items():
        assert hits >= least and hits >= decontamination.SHARE * length
        assert hits == sum(a == b for a, b in zip(texts[d].split()[first : first + length], words[first - 20 :], strict=False))
    cut = words[: least - 1]  # one word too few
    assert not list(decontamination.overlaps(["x " * 20 + " ".join(cut) + " y" * 20], seeds, known))


def test_widest_stretch_against_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(400):
        same = rng.random(rng.integers(1, 40)) < 0.8
        at = int(rng.integers(len(same)))
        same[at] = True
        a, b = decontamination.widest_stretch(same, at)
        want = max(int(same[i:j].sum()) for i in range(at + 1) for j in range(at + 1, len(same) + 1) if 5 * same[i:j].sum() >= 4 * (j - i))
        assert same[a:b].sum() == want and 5 * want >= 4 * (b - a)


def test_decontamination_against_brute_force(spark, sf):
    docs, bench = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    norm = lambda t: [w for w in (x.lower().strip(decontamination.EDGE) for x in (t or "").split()) if w]
    items = {r.item_id: norm(r.text) for r in bench.collect()}
    want = set()
    for r in docs.collect():
        ws = norm(r.text)
        places = defaultdict(list)
        for p, w in enumerate(ws):
            places[w].append(p)
        for i, item in items.items():
            need = min(decontamination.LEAST, math.ceil(decontamination.SHARE * len(item)))
            for q, w in enumerate(item):
                if any(ws[p : p + need] == item[q : q + need] for p in places[w] if len(item) - q >= need):
                    want.add((r.doc_id, i))
                    break
    got = {(r.doc_id, r.item_id) for r in decontamination.contamination(docs, bench).collect()}
    assert want <= got
    assert len(got) <= len(want) + 3
    kept = decontamination.clean(docs, bench)
    assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in docs.collect()} - {d for d, _ in got}


def test_decontamination_edges_and_blocks(spark, sf, monkeypatch):
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    text = bench.first().text
    docs = documents(spark, [*ODD, (9, text), (None, text)])
    pairs = decontamination.contamination(docs, bench).collect()
    assert {r.doc_id for r in pairs} == {9, None}
    assert decontamination.contamination(docs, bench.limit(0)).count() == 0
    assert decontamination.contamination(docs.limit(0), bench).count() == 0
    monkeypatch.setattr(decontamination.benchmark_blocks, "__defaults__", (500,))
    assert Counter(map(tuple, decontamination.contamination(docs, bench).collect())) == Counter(map(tuple, pairs))


# SimHash


def brute_fingerprint(text):
    ws = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not ws:
        return 0
    shingles = [" ".join(ws[i : i + 3]) for i in range(len(ws) - 2)] or [" ".join(ws)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def brute_components(rows):
    top = list(range(len(rows)))

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if (rows[i][1] ^ rows[j][1]).bit_count() <= 2:
                top[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return [least.get(find(i)) for i in range(len(rows))]


def test_simhash_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").union(spark.createDataFrame([(5000 + k if i else None, t) for k, (i, t) in enumerate(ODD)], "doc_id long, text string"))
    rows = [(r.doc_id, brute_fingerprint(r.text)) for r in docs.collect()]
    want = Counter((d, f"{f:016x}", c) for (d, f), c in zip(rows, brute_components(rows), strict=True))
    assert Counter((r.doc_id, r.fingerprint, r.component_id) for r in simhash.near_duplicates(docs).collect()) == want


def test_hot_shards_split(spark):
    rnd = random.Random(2)
    base = rnd.getrandbits(64)
    fps = {base ^ sum(1 << b for b in rnd.sample(range(64), rnd.randrange(4))) for _ in range(150)} | {rnd.getrandbits(64) for _ in range(100)}
    rows = [(k, f) for k, f in enumerate(sorted(fps))]
    frame = spark.createDataFrame([(simhash._signed(f),) for _, f in rows], "fp long")
    roots = {r.node: r.root for r in connected_components(simhash.fingerprint_links(frame, 2, 64)).collect()}
    want = defaultdict(set)
    for (d, f), c in zip(rows, brute_components(rows), strict=True):
        want[c].add(f)
    got = defaultdict(set)
    for _, f in rows:
        got[roots.get(simhash._signed(f), simhash._signed(f))].add(f)
    assert sorted(map(sorted, want.values())) == sorted(map(sorted, got.values()))


def test_forest_finds_all_links():
    rng = np.random.default_rng(1)
    fp = np.unique(np.concatenate([rng.integers(0, 1 << 63, 50).astype(np.uint64) ^ np.uint64(m) for m in (0, 1, 3, 5, 7)]))
    shard = np.sort(rng.integers(0, 6, len(fp)))
    i, j = simhash.bk_forest_links(shard, fp)
    want = {(a, b) for a in range(len(fp)) for b in range(a + 1, len(fp)) if shard[a] == shard[b] and int(fp[a] ^ fp[b]).bit_count() <= 2}
    assert {(min(a, b), max(a, b)) for a, b in zip(i.tolist(), j.tolist(), strict=True)} == want


def test_components_of_a_long_path_and_a_star(spark):
    edges = [(k, k + 1) for k in range(300)] + [(1000, 1001 + k) for k in range(300)] + [(5000, 5000)]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert len({got[k] for k in range(301)}) == 1 and len({got[1000 + k] for k in range(301)}) == 1 and got[0] != got[1000]
    assert connected_components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_keep_first(spark):
    docs = documents(spark, [(3, "a b c d e"), (2, "a b c d e"), (2, "a b c d e"), (4, "other text of its own here"), (None, "a b c d e")])
    kept = simhash.keep_first(docs)
    assert kept.columns == docs.columns
    assert Counter(r.doc_id for r in kept.collect()) == Counter([2, 4, None])


# classifiers


def test_site_quality(spark, sf):
    sf = sf.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    # fitted on half of the labels, held against the other half
    got = site_quality.judge(docs, labels.filter("doc_id % 2 = 0")).join(labels.filter("doc_id % 2 = 1"), "doc_id")
    rows = got.select("quality", "__kept").collect()
    good = [r for r in rows if r.quality == 1]
    assert sum(r["__kept"] for r in good) >= 0.98 * len(good)
    assert sum(r["__kept"] == (r.quality == 1) for r in rows) >= 0.95 * len(rows)


def test_site_posteriors_against_brute_force(spark):
    rows = [(h, p, x) for h, p, x in [("a", "x", 900_000), ("a", "x", 800_000), ("a", "y", 100_000), ("b", "x", 500_000), ("c", "z", 990_000)]]
    sites, g = site_quality.site_sums(spark.createDataFrame(rows, "host string, path string, p long"))
    assert g["mean"] == pytest.approx(sum(x for *_, x in rows) / 5e6)
    got = {(r.host, r.path): (r.path_p, r.path_n, r.host_p, r.host_n) for r in sites.collect()}
    assert got["a", "x"] == (1_700_000, 2, 1_800_000, 3) and got["c", "z"] == (990_000, 1, 990_000, 1)


def test_sites_decide_doubtful_documents(spark, sf):
    """Texts between good and bad: the same text is kept on a good site, and rejected on a bad one; clear ones aren't moved."""
    sf = sf.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    known = docs.join(labels, "doc_id").select("doc_id", "text", "quality").orderBy("doc_id").collect()
    weights = site_quality.fit(docs, labels)
    p = lambda t: 1 / (1 + math.exp(-float(site_quality.spread(np.array(site_quality.measures(t))) @ np.array(weights))))
    doubtful = []
    for good in (r.text for r in known if r.quality == 1 and 30 < len(r.text.split()) < 200):
        ws = good.split()
        for share in range(1, 60):
            text = " ".join(w + "###" if k * 60 % len(ws) < share * len(ws) // 60 else w for k, w in enumerate(ws))
            if 0.4 < p(text) < 0.6:
                doubtful.append(text)
                break
        if len(doubtful) == 12:
            break
    assert len(doubtful) >= 6
    good, bad = ([r.text for r in known if r.quality == q][:60] for q in (1, 0))
    rows = []
    for host, texts in (("fine.example", good), ("junk.example", bad)):
        for lang in ("en", "de"):
            rows += [(10**6 + len(rows) + k, t, lang, host, "clear") for k, t in enumerate(texts)]
            rows += [(2 * 10**6 + len(rows) + k, t, lang, host, "doubtful") for k, t in enumerate(doubtful)]
    planted = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, kind string")
    # the classifier is fitted on the given documents; none of the planted ones has a label
    both = planted.unionByName(docs.select("doc_id", "text", "lang", F.lit("mixed.example").alias("source"), F.lit("given").alias("kind")))
    got = site_quality.judge(both, labels).filter("kind <> 'given'").collect()
    kept = lambda host, kind: [r["__kept"] for r in got if r.source == host and r.kind == kind]
    assert np.mean(kept("fine.example", "doubtful")) >= 0.95 and np.mean(kept("junk.example", "doubtful")) <= 0.05
    assert np.mean(kept("fine.example", "clear")) >= 0.95 and np.mean(kept("junk.example", "clear")) <= 0.05
    assert any((r["__document"] >= 0.5) != r["__kept"] for r in got if r.kind == "doubtful")
    small = site_quality.judge(both, labels, texts=False)
    assert "text" not in small.columns and Counter((r.doc_id, r["__kept"], round(r["__score"], 9)) for r in small.filter("kind <> 'given'").collect()) == Counter((r.doc_id, r["__kept"], round(r["__score"], 9)) for r in got)


def test_site_quality_edges(spark, sf):
    docs = spark.createDataFrame([(i, t, None if k % 2 else "en", None if k % 3 else "s", "z") for k, (i, t) in enumerate(ODD)], "doc_id long, text string, lang string, source string, host string")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    assert site_quality.judge(docs, labels).count() == len(ODD)  # no labelled rows among them but id 1 and so on
    assert site_quality.keep_good(docs, labels.limit(0)).count() == len(ODD)
    assert site_quality.keep_good(docs, labels).columns == docs.columns
    assert site_quality.judge(docs.limit(0), labels).count() == 0


@pytest.fixture(scope="module")
def scorer(spark, sf):
    sf = sf.replace("0.001", "0.1")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = toxicity.training_rows(docs, labels)
    return toxicity.train([t for t, _ in rows], [y for _, y in rows])


def test_toxicity_held_out(spark, sf, scorer):
    sf = sf.replace("0.001", "0.1")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = toxicity.score_documents(docs, scorer).filter("held_out").join(labels, "doc_id").select("predicted", "toxic", "score").collect()
    hits = sum(r.predicted and r.toxic for r in rows)
    assert all(0 <= r.score <= 1 for r in rows)
    assert hits >= 0.85 * sum(r.toxic for r in rows) and hits >= 0.85 * sum(r.predicted for r in rows)


def test_toxicity_edges(spark, scorer):
    docs = documents(spark, ODD).withColumn("toxic", F.lit(1))
    rows = toxicity.score_documents(docs, scorer).collect()
    assert len(rows) == len(ODD) and len({r.score for r in rows if r.doc_id in (2, 3, 4)}) == 1
    assert {r.predicted for r in rows} == {0}
    assert {r.score for r in toxicity.score_documents(docs, None).collect()} == {0.0}
    assert toxicity.score_documents(docs.limit(0), scorer).count() == 0
    assert toxicity.train(["a"], [1]) is None


def test_toxicity_gaps_and_long_words(scorer):
    margin = lambda w: scorer.margins([w])[0]
    assert margin("idiot") > 0 and margin("idi-ot") > 0 and margin("i.d.i.o.t") > 0 and margin("the") < 0
    assert margin("x" * 100 + "worthless" + "y" * 100) > margin("x" * 209)
    assert "idiot" in toxicity.units_of("you i d i o t !")


def test_kernel_matches_definition():
    units = ["abcde", "axbxc", "abc"]
    alphabet = toxicity.Alphabet.of(units)

    def phi(u):
        s, out = [0, *alphabet.codes(u).tolist(), 1], Counter()
        for a in range(len(s)):
            for places in toxicity.OFFSETS:
                if a + places[-1] < len(s):
                    out[(s[a], *(s[a + p] for p in places))] += toxicity.DECAY ** (places[-1] + 1)
        return out

    table = toxicity.landmark_table(units, alphabet)
    got, norm = table.sums(units, alphabet), toxicity.scale(units)
    for i, u in enumerate(units):
        for j, v in enumerate(units):
            a, b = phi(u), phi(v)
            assert got[i, j] == pytest.approx(sum(a[x] * b[x] for x in a) * norm[i] * norm[j])


# HTML

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p><p>no";</script></head><body>
<header><a href="/">Site</a></header><nav><ul><li><a href="/a">Menu one</a><li><a href="/b">Menu two</a></ul></nav>
<div class="cookie-notice">We use cookies on this site to make it better for you, please accept them all now.</div>
<aside>Side text that is long enough to look like some content of the page, but it is not.</aside>
<article><h1>A &amp; B</h1><p>First   paragraph with <b>bold &lt;text&gt; and a <a href="/x">link</a>.<br>More of it here in the same paragraph.
<p>Short.</p><form><input><label>Name</label><button>Go</button></form><div class="ad">Buy this thing now, it is cheap and good!</div>
<ul><li>Item one of a list in the article</li><li>Item two of it</li></ul><p>Last paragraph, again long enough to be content.</p></article>
<section id="comments"><p>Reader says that this is a very interesting article and so on and on.</p></section>
<footer>&copy; somebody</footer><!-- end --></body></html>"""


def article_of(html):
    """The text of a given page's article, read with patterns: blocks and breaks are white space, other tags nothing."""
    inner = re.search(r"<article>(.*?)</article>", html, re.S)[1]
    return " ".join(unescape(re.sub(r"<[^>]+>", "", re.sub(r"</?(p|h1|br)\b[^>]*>", " ", inner))).split())


VARIANTS = {
    "as they are": lambda h: h,
    "classes stripped": lambda h: re.sub(r' class="[^"]*"', "", h),
    "classes swapped": lambda h: h.replace("<article>", '<article class="ad">').replace('<div class="ad">', '<div class="content">'),
    "no telling names": lambda h: re.sub(r"<(/?)(nav|footer|article)\b", r"<\1div", re.sub(r' class="[^"]*"', "", h)),
}


@pytest.fixture(scope="module")
def given_pages(sf):
    import duckdb

    return [h for (h,) in duckdb.sql(f"SELECT html FROM '{sf.replace('0.001', '0.01')}/pages.parquet'").fetchall()]


@pytest.mark.parametrize("name", VARIANTS)
def test_given_pages(given_pages, name):
    right = sum(html_text.main_text(VARIANTS[name](h)) == article_of(h) for h in given_pages)
    assert right >= (0.93 if name == "no telling names" else 1) * len(given_pages)


def test_clusters_select_the_text(given_pages, monkeypatch):
    """With every line in the high cluster and every region chosen, no page comes out right; without names nearly all do."""
    with monkeypatch.context() as m:
        m.setattr(html_text, "FOR", 1.0)
        m.setattr(html_text, "AGAINST", 1.0)
        m.setattr(html_text, "LEAST", 0.0)
        assert sum(html_text.main_text(h) == article_of(h) for h in given_pages) >= 0.9 * len(given_pages)
    monkeypatch.setattr(html_text, "threshold", lambda values: 0.0)
    assert sum(html_text.main_text(h) == article_of(h) for h in given_pages) == 0


def test_smoothing_and_threshold_against_brute_force():
    rng = np.random.default_rng(4)
    for _ in range(200):
        n = int(rng.integers(1, 30))
        ratio, box = np.round(rng.random(n) * 100), np.sort(rng.integers(0, 4, n))
        kernel = lambda d: math.exp(-(d**2) / (2 * html_text.SIGMA**2))
        near = [[j for j in range(n) if abs(i - j) <= html_text.REACH and box[i] == box[j]] for i in range(n)]
        want = [sum(kernel(i - j) * ratio[j] for j in js) / sum(kernel(i - j) for j in js) for i, js in enumerate(near)]
        assert np.allclose(html_text.smoothed(ratio, box), want)
        v = np.unique(ratio)
        if len(v) > 1 and v[-1] >= 2 * v[0]:
            square = lambda x: float(((x - x.mean()) ** 2).sum())
            best = min(square(ratio[ratio < c]) + square(ratio[ratio >= c]) for c in v[1:])
            cut = html_text.threshold(ratio)
            assert square(ratio[ratio < cut]) + square(ratio[ratio >= cut]) == pytest.approx(best)
        else:
            assert html_text.threshold(ratio) == v[0]


def test_layouts():
    para = "<p>" + "A long paragraph of the article goes on with many words. " * 5 + "</p>"
    menu, side = "<ul>" + "".join(f"<li><a href={k}>Menu entry {k}</a></li>" for k in range(9)) + "</ul>", "<div>" + "<p>Teaser text, short.</p><p><a href=1>Read more</a></p>" * 4 + "</div>"
    comments = "<div class=comments>" + "<p>A reader says that the article is interesting, and goes on about it for a while.</p>" * 3 + "</div>"
    story = f"<h1>Title</h1>{para * 4}<p>Short end.</p>"
    want = html_text.main_text(f"<article>{story}</article>")
    assert want.startswith("Title A long") and want.endswith("Short end.")
    pages = {
        "wrapped": f"<body><div><div>{menu}</div><div>{side}<div>{story}</div></div><div>Imprint of the site</div></div></body>",
        "comments in main": f"<body><main>{story}{comments}<aside>{para}</aside></main></body>",
        "comments after": f"<body><div>{menu}</div><div>{story}</div>{comments}</body>",
        "page in a form": f"<body><form><div>{menu}</div><div>{story}</div><div>Imprint of the site</div></form></body>",
        "notice first": f"<body><div class=cookie-notice>{'We use cookies to make it better. ' * 6}</div><div>{story}</div></body>",
        "bare body": f"<body>{menu}{story}{side}</body>",
        "sections": f"<body><div>{menu}</div><div><div><h1>Title</h1>{para}</div><div>{para * 2}</div><div>{para}<p>Short end.</p></div></div><div>Imprint</div></body>",
    }
    for name, page in pages.items():
        assert html_text.main_text(page) == want, name
    # nothing but evidence against it, and little of it
    assert html_text.main_text(f"<body><nav>{menu}</nav><div class=ad>Buy this now.</div><article></article><footer>&copy; Site</footer></body>") == ""


def test_main_text():
    want = "A & B First paragraph with bold <text> and a link. More of it here in the same paragraph. Short. Item one of a list in the article Item two of it Last paragraph, again long enough to be content."
    assert html_text.main_text(PAGE) == want


def test_main_text_without_semantic_tags():
    page = "<div id=top class='menu'><a href=1>One</a> <a href=2>Two</a></div><div class=text><p>" + "Some sentence of the story. " * 20 + "</p><p>Tiny.</p><p>" + "Another sentence of it. " * 20 + "</p></div><div class='footer'>Imprint</div>"
    text = html_text.main_text(page)
    assert text.startswith("Some sentence") and "Tiny." in text and "Imprint" not in text and "One" not in text


def test_short_lines_of_an_article_stay():
    para, items = "<p>" + "A long paragraph of the article goes on with many words. " * 6 + "</p>", [f"Item no {k:03d}." for k in range(14)]
    short = {
        "list": "<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>",
        "list of paragraphs": "<ol>" + "".join(f"<li><p>{x}</p>" for x in items) + "</ol>",
        "table": "<table>" + "".join(f"<tr><th>{k}</th><td>{x}</td><td>{k}</td></tr>" for k, x in enumerate(items)) + "</table>",
        "cells of lines": "<table>" + "".join(f"<tr><td><p>{x}</p><p>{k}</p></td></tr>" for k, x in enumerate(items)) + "</table>",
        "definitions": "<dl>" + "".join(f"<dt>{k}<dd>{x}" for k, x in enumerate(items)) + "</dl>",
        "section": "<section><div>" + "".join(f"<p>{x}</p>" for x in items) + "</div></section>",
        "details": "<details><summary>More</summary><div>" + "".join(f"<p>{x}</p>" for x in items) + "</div></details>",
    }
    side = "<div>" + "<p>Side.</p>" * 14 + "</div><div>" + "<p><a href=1>Link</a></p>" * 8 + "</div>"
    for name, part in short.items():
        for start, end in (("<article>", "</article>"), ("<main><section>", "</section></main>"), ("<div>", "</div>"), ("<article><div>", "</div></article>")):
            text = html_text.main_text(f"<html><body><nav><a href=1>Menu</a></nav>{side}{start}<h1>Title</h1>{para * 3}{part}{para * 3}{end}</body></html>")
            assert all(x in text for x in items), (name, start)
            assert "Side." not in text, (name, start)
    apart = f"<article><section>{para * 3}</section><section>{short['table']}</section><section>{short['list']}</section></article>"
    assert all(html_text.main_text(apart).count(x) == 2 for x in items)


def test_html_edges(spark):
    rows = [(1, "u", None), (2, None, ""), (None, "u", "<p>one &amp; two"), (3, "u", "no tags at all"), (3, "u", "no tags at all"), (4, "u", "<script>x"), (5, "u", "<p>" + "long " * 50000), (6, "u", "</p></div><b><i>x")]
    pages = spark.createDataFrame([(*r, "t") for r in rows], "page_id long, url string, html string, text string")
    got = Counter((r.page_id, r.url, r.text, r.n_chars) for r in html_text.extract_text(pages).collect())
    want = {1: "", 2: "", None: "one & two", 3: "no tags at all", 4: "", 5: ("long " * 50000).strip(), 6: "x"}
    assert got == Counter((i, u, want[i], len(want[i])) for i, u, _ in rows)
    assert html_text.extract_text(pages.limit(0)).count() == 0


# pipeline


def test_pipeline_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_classifier", "simhash_near_dedup", "benchmark_decontamination", "secret_scans", "sentencepiece"]
    out = corpus_pipeline.run(spark, sf)
    assert out.filter("not lossless").isEmpty()
    kept = {r.doc_id for r in out.collect()}
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    assert not any(labels.get(i) == 0 for i in kept)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        nxt = stage(spark, docs, sf)
        assert nxt.columns == docs.columns and nxt.count() <= docs.count()
        docs = nxt.cache()
    assert {r.doc_id for r in docs.collect()} == kept
    texts = {r.doc_id: r.text for r in docs.collect()}
    model = segmentation.read_model(segmentation.model_path())
    assert {r.doc_id: r.text for r in segmentation.decode_documents(out, model).collect()} == texts
    assert all(r.n_chars == len(r.text) for r in docs.collect())
