"""Operators on the given tables: SQL, brute force, round trips, held-out accuracy."""

import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from plain_versions import ascii_lower, exact_components, shingle_set

from hueweave.llm import (catalog, decontaminate, embedding_dedup, html_extract, minhash_dedup, mixing, quality, textkit, token_orc, toxicity,
                          url_filter, warc)

SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


@pytest.mark.parametrize("name", sorted(catalog.oracle_sql()))
@pytest.mark.parametrize("sf_dir", [SMALL, MIDDLE])
def test_query_equals_duckdb(spark, oracle, same_rows, name, sf_dir):
    same_rows(catalog.queries()[name](spark, sf_dir), oracle(catalog.oracle_sql()[name], sf_dir))


def test_minhash_equals_exact_join(spark):
    docs = spark.read.parquet(f"{MIDDLE}/documents.parquet").toPandas()
    sets = {i: shingle_set(t) for i, t in zip(docs.doc_id, docs.text)}
    where, linked = defaultdict(list), []
    for i, s in sets.items():
        for x in s:
            where[x].append(i)
    for i, s in sets.items():
        for j, n in Counter(j for x in s for j in where[x] if j < i).items():
            if 100 * n >= 85 * (len(s) + len(sets[j]) - n):
                linked.append((i, j))
    want = exact_components(sets, linked)
    for r in minhash_dedup.query(spark, MIDDLE).collect():
        assert (r.n_shingles, r.component_id, r.kept) == (len(sets[r.doc_id]), want[r.doc_id], r.doc_id == want[r.doc_id])


def test_minhash_estimates_follow_similarity():
    rng = np.random.default_rng(0)
    pool = rng.integers(0, 1 << 63, 3000).astype(np.uint64)
    for shared in (200, 600, 900):
        a, b = textkit.mix(pool[:1000]), textkit.mix(pool[1000 - shared: 2000 - shared])
        x = minhash_dedup.sketches(np.concatenate([a, b]), np.array([0, len(a)]))
        got = minhash_dedup.estimate(*minhash_dedup._counts(x[:1], x[1:]), np.array([1000.0]), np.array([1000.0]))[0]
        assert abs(got - shared / (2000 - shared)) < 0.16
    # registers merge by maximum
    parts = minhash_dedup.sketches(textkit.mix(pool[:500]), np.array([0, 200]))
    assert (parts.max(axis=0) == minhash_dedup.sketches(textkit.mix(pool[:500]), np.array([0]))[0]).all()


def test_minhash_chain_of_near_copies(spark):
    base = [f"w{i}" for i in range(400)]
    docs = []
    for n in range(60):
        words = list(base)
        for k in range(n):
            words[k * 6] = f"x{k}"  # neighbours differ by one word, the ends by many
        docs.append((n + 1, " ".join(words)))
    docs += [(100, "something else entirely " * 30), (101, " ".join(base[:399]))]
    sets = {i: shingle_set(t) for i, t in docs}
    for percent in (80, 85, 95):
        got = {r.doc_id: r.component_id for r in minhash_dedup.near_duplicates(spark, spark.createDataFrame(docs, "doc_id long, text string"), percent).collect()}
        linked = [(i, j) for i in sets for j in sets if i < j and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j])]
        assert got == exact_components(sets, linked)


def test_embeddings_equal_brute_force(spark):
    e = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").toPandas().sort_values("vec_id")
    u = np.array(e.embedding.tolist(), float)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    ids = e.vec_id.tolist()
    want = exact_components(ids, [(ids[i], ids[j]) for i, j in zip(*np.nonzero(near)) if i < j])
    got = embedding_dedup.query(spark, "/root/testdata/sf0.1").toPandas().sort_values("vec_id")
    assert got.n_links.tolist() == (near.sum(1) - 1).tolist()
    assert got.component_id.tolist() == [want[i] for i in ids]


def test_embedding_recall_at_the_threshold(spark):
    """Pairs just above the threshold, without help from nearer ones."""
    rng, rows = np.random.default_rng(1), []
    for k in range(300):
        a, b = rng.standard_normal(64), rng.standard_normal(64)
        a /= np.linalg.norm(a)
        b -= (a @ b) * a
        b /= np.linalg.norm(b)
        rows += [(2 * k, a.tolist()), (2 * k + 1, (0.951 * a + np.sqrt(1 - 0.951 ** 2) * b).tolist())]
    got = embedding_dedup.near_duplicates(spark, spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    assert got.where("n_links = 1").count() >= 0.95 * 600


def planted_pairs(spark, pairs, cosine):
    rng, rows = np.random.default_rng(11), []
    for k in range(pairs):
        a, b = rng.standard_normal(64), rng.standard_normal(64)
        a /= np.linalg.norm(a)
        b -= (a @ b) * a
        b /= np.linalg.norm(b)
        rows += [(2 * k, a.tolist()), (2 * k + 1, (cosine * a + np.sqrt(1 - cosine ** 2) * b).tolist())]
    return spark.createDataFrame(rows, "vec_id long, embedding array<double>")


def test_isolated_pairs_are_hardly_lost(spark):
    got = embedding_dedup.near_duplicates(spark, planted_pairs(spark, 2000, 0.9501))
    assert got.where("n_links = 1").count() >= 0.999 * 4000


def test_tokens_equal_the_library(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(token_orc.tokenizer_path())
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").toPandas().sort_values("doc_id")
    at = 0
    got = token_orc.query(spark, SMALL).toPandas().sort_values("doc_id")
    for row, text in zip(got.itertuples(), docs.text):
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 2]
        assert (row.start, row.n_tokens, row.ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)


def test_pieces_equal_the_library():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(token_orc.tokenizer_path())
    rng = np.random.default_rng(3)
    signs = list("ab'st rvelmd  \n\t é1٣.,!<|endoftext|>　漢字😀ᰟİ\x1c\x85")
    texts = ["".join(rng.choice(signs, rng.integers(0, 40))) for _ in range(2000)] + ["don't we'll 's'd '' 'tis I'VE", "", " ", "\n\n", " a", "a ", "  's", "\n's", "<|endoftext|>", "hello <|endoftext|> world", "<|endoftext|><|endoftext|>x", "<|endoftext| >"]
    coder = token_orc.PieceEncoder(token_orc.tokenizer_path(), cache=500)
    got = []
    for _, off, data in textkit.slices(pa.array(texts), 4096):
        ids, n = coder.encode(data, off)
        got += np.split(ids, np.cumsum(n)[:-1])
    want = [[*e.ids, 2] for e in t.encode_batch(texts, add_special_tokens=False)]
    assert [g.tolist() for g in got] == want


def test_orc_lookup_and_stored_ids(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    path = f"file://{tmp_path}/ids.orc"
    token_orc.write_tokens(docs, path)
    every = token_orc.read_tokens(spark, path).orderBy("start").toPandas()
    assert every.doc_id.is_monotonic_increasing and (every.start.diff().dropna() == every.n_tokens[:-1].values).all()
    assert [len(x) for x in every.ids] == every.n_tokens.tolist()
    got = token_orc.lookup(spark, path, [3, 7]).toPandas().sort_values("doc_id")
    assert got.doc_id.tolist() == [3, 7] and list(got.ids.iloc[0]) == list(every.ids[every.doc_id == 3].iloc[0])


@pytest.mark.parametrize("module, label, least", [(toxicity, "toxic", 0.95), (quality, "quality", 0.97)])
def test_classifiers_on_held_out_rows(spark, module, label, least):
    sf = "/root/testdata/sf0.1"
    got = module.query(spark, sf).toPandas().merge(spark.read.parquet(f"{sf}/labels.parquet").toPandas(), on="doc_id")
    held = got[got.held_out]
    assert held.score.between(0, 1).all() and len(held) > 500
    order, y = held.score.rank(), held[label]
    auc = (order[y == 1].sum() - (y == 1).sum() * ((y == 1).sum() + 1) / 2) / ((y == 1).sum() * (y == 0).sum())
    assert auc >= least
    assert (held.predicted == (held.score >= module.THRESHOLD)).all()
    part = 3 if label == "toxic" else 5
    rest = 1 if label == "toxic" else 0
    assert all((zlib.crc32(str(i).encode()) % part == rest) == h for i, h in zip(got.doc_id, got.held_out))


def test_quality_scores_equal_an_independent_scorer(spark):
    """Scores of whole texts against a plain Python dot product over the model's weights, and recall at the query's threshold."""
    import pickle

    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = quality.train(docs, labels)
    ids, weights, bias = pickle.loads(model)
    weight = dict(zip(ids.tolist(), weights.tolist()))
    token = re.compile(rb"[A-Za-z0-9\x80-\xff]+|([^\x20\x09-\x0dA-Za-z0-9\x80-\xff])\1*")
    rows = docs.limit(300).toPandas()
    got = {r.doc_id: r.score for r in quality.score(spark, docs.limit(300), model).collect()}
    hashed = lambda data: textkit.run_hashes(np.frombuffer(data, np.uint8), np.array([0]), np.array([len(data)]))[0]
    for d, text in zip(rows.doc_id, rows.text):
        tokens = [hashed(m[0]) for m in token.finditer((text or "").encode())]
        pairs = [textkit.fold(np.array(p, np.uint64), 2)[0] for p in zip(tokens, tokens[1:])]
        grams = [int(x) >> (64 - quality.BITS) for x in [*tokens, *pairs]]
        z = bias + sum(weight.get(g, 0.0) for g in set(grams)) * quality.SCALE / max(1, len(grams))
        assert got[d] == pytest.approx(1 / (1 + np.exp(-np.clip(z, -60, 60))), abs=1e-4)
    frame = quality.query(spark, "/root/testdata/sf0.1").toPandas().merge(labels.toPandas(), on="doc_id")
    held = frame[frame.held_out]
    assert (held.predicted == held.quality).mean() >= 0.985
    assert (held.predicted[held.quality == 0] == 0).mean() >= 0.95 and (held.predicted[held.quality == 1] == 1).mean() >= 0.99


def test_toxicity_scores_equal_an_independent_scorer(spark):
    """Scores against n-grams cut from Python strings, and no false alarms at the query's threshold."""
    import pickle

    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.train(docs, labels)
    ids, weights, bias = pickle.loads(model)
    weight = dict(zip(ids.tolist(), weights.tolist()))
    low = {c: c + 32 for c in [*range(65, 91), *(c for c in range(0xC0, 0xDF) if c != 0xD7)]} | {c: 32 for c in [*range(33), 0xA0]}
    mask, mult, step = (1 << 64) - 1, int(toxicity._MULT), int(toxicity._STEP)

    def feature(gram):
        state = ord(gram[0])
        for c in gram[1:]:
            state = (state * step + ord(c)) & mask
        return (((state * mult + len(gram)) & mask) * mult & mask) >> (64 - toxicity.BITS)

    rows = docs.limit(60).toPandas()
    got = {r.doc_id: r.score for r in toxicity.score(spark, docs.limit(60), model).collect()}
    for d, text in zip(rows.doc_id, rows.text):
        t = f" {(text or '').translate(low)} "
        grams = {feature(t[k:k + n]) for n in toxicity.GRAMS for k in range(len(t) - n + 1)}
        z = bias + sum(weight.get(g, 0.0) for g in grams)
        assert got[d] == pytest.approx(1 / (1 + np.exp(-np.clip(z, -60, 60))), abs=1e-3)
    frame = toxicity.query(spark, "/root/testdata/sf0.1").toPandas().merge(labels.toPandas(), on="doc_id")
    held = frame[frame.held_out]
    assert held.predicted[held.toxic == 0].mean() <= 0.005 and held.predicted[held.toxic == 1].mean() >= 0.7


def test_decontamination_equals_brute_force(spark):
    docs = spark.read.parquet(f"{MIDDLE}/documents.parquet").toPandas()
    items = spark.read.parquet(f"{MIDDLE}/benchmark.parquet").toPandas()
    word = re.compile(r"[A-Za-z0-9\u0080-\U0010ffff]+")
    words = lambda t: word.findall(ascii_lower(t))
    sh = lambda w: [tuple(w[k:k + 5]) for k in range(max(1, len(w) - 4))] if w else []
    want = set()
    bench = [(i, words(t), Counter(sh(words(t)))) for i, t in zip(items.item_id, items.text)]
    for d, t in zip(docs.doc_id, docs.text):
        w = words(t)
        every = set(sh(w))
        for i, iw, ic in bench:
            if not every & set(ic):
                continue
            n = min(len(iw), len(w))
            for s in range(len(w) - n + 1):
                c = Counter(sh(w[s:s + n]))
                m = sum((c & ic).values())
                if m / (sum(c.values()) + sum(ic.values()) - m) >= 0.8:
                    want.add((d, i))
                    break
    got = {(r.doc_id, r.item_id) for r in decontaminate.query(spark, MIDDLE).collect()}
    assert got == want and want


def test_decontamination_finds_changed_passages(spark):
    rng = np.random.default_rng(5)
    vocabulary = [f"{a}{b}" for a in "bcdfgklmnprst" for b in ("ala", "eno", "itu", "ora", "ude")]
    item = list(rng.choice(vocabulary, 60))
    filler = list(rng.choice(vocabulary, 300))
    one = item[:20] + ["changed"] + item[21:]
    docs = [(1, " ".join(filler[:100] + item + filler[100:])), (2, " ".join(filler[:50] + one + filler[50:])), (3, " ".join(filler)),
            (4, "\n".join(x.upper() + "!" for x in item)), (5, " ".join(item[:30])), (6, " ".join(item[:58]))]
    got = decontaminate.matches(spark, spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(9, " ".join(item)), (8, ""), (7, None)], "item_id long, text string"))
    assert {r.doc_id: r.first_word for r in got.collect()} == {1: 100, 2: 50, 4: 0, 6: 0}


def test_short_items_and_multi_index(spark):
    docs = [(1, "the quick fox"), (2, "a the quick fox jumps over it"), (3, "quick fox")]
    got = decontaminate.matches(spark, spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(1, "The quick fox")], "item_id long, text string"))
    assert sorted(r.doc_id for r in got.collect()) == [1, 2]
    # any fingerprint within the radius is a candidate
    index = decontaminate.Index([(1, " ".join(f"w{i}" for i in range(30)))])
    bits = decontaminate.BLOCKS * decontaminate.BLOCK_BITS
    rng = np.random.default_rng(2)
    for _ in range(200):
        flip = np.zeros(bits, np.uint8)
        flip[rng.choice(bits, decontaminate.RADIUS, replace=False)] = 1
        window, item = index.candidates(index.prints ^ np.packbits(flip).view(np.uint64)[None, :], 30)
        assert item.tolist() == [0]


def test_multi_index_is_selective():
    rng = np.random.default_rng(4)
    items = [(i, " ".join(f"w{x}" for x in rng.integers(0, 5000, 40))) for i in range(300)]
    index = decontaminate.Index(items)
    assert len(index.block_matches(rng.integers(0, 1 << 63, (2000, decontaminate.BLOCKS), np.int64).view(np.uint64), 40)[0]) < 2000 * 300 * 0.001


def test_sliding_fingerprints_equal_single_ones():
    rng = np.random.default_rng(6)
    shingles = rng.integers(0, 1 << 63, 9000, np.int64).view(np.uint64)
    for span, starts in ((7, np.arange(8990)), (300, np.array([0, 1, 2, 900, 901, 5000, 5299, 8700])), (5000, np.arange(0, 4000, 3))):
        got = decontaminate.window_fingerprints(shingles, starts, span)
        for k in range(0, len(starts), max(1, len(starts) // 40)):
            assert (got[k] == decontaminate.fingerprint(shingles[starts[k]: starts[k] + span])).all()


def test_texts_of_one_id_are_one_node(spark):
    rng = np.random.default_rng(8)
    a, b, c = (" ".join(f"{x}{n}" for n in rng.integers(0, 10 ** 6, 40)) for x in "abc")
    docs = [(3, a), (5, a), (5, b), (9, b), (7, c), (7, c), (8, ""), (5, "")]
    got = minhash_dedup.near_duplicates(spark, spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.component_id, r.kept) for r in got if r.n_shingles) == [
        (3, 3, True), (5, 3, False), (5, 3, False), (7, 7, True), (7, 7, True), (9, 3, False)]
    assert sorted((r.doc_id, r.component_id, r.kept) for r in got if not r.n_shingles) == [(5, 5, True), (8, 8, True)]


def test_no_document_comes_more_than_twice(spark):
    docs = [(i, "s" if i % 2 else "t", "" if i % 5 == 0 else " ".join(["w"] * (i % 7 + (90 if i % 2 else 0)))) for i in range(400)]
    df = spark.createDataFrame(docs, "doc_id long, source string, text string")
    copies = {r.doc_id: r["count"] for r in mixing.mix(spark, df).groupBy("doc_id").count().collect()}
    plan = mixing.mix_plan(spark, df).collect()
    assert max(copies.values()) == 2 and {r.doc_id: r.copies for r in plan if r.copies} == copies
    assert any(r.target == 2 * r.source_size for r in plan)


def test_html_extraction():
    page = """<html><head><title>T</title><style>p{}</style></head><body><nav><a href=/>Home</a></nav><header>Site</header>
    <div class="cookie-notice">We use cookies</div><div class="ad">Buy</div><article><header><h1>Head &amp; line</h1></header><p>One
    two<br>three<p>Four <b>bold<p>Five</b> six<ul><li>a<li>b</ul><!-- <p>no</p> --><script>var x = "<p>";</script><form><p>Name</form>
    <aside>Related</aside><section id="comments"><p>First!</p></section></article><div class="sidebar">Side</div><footer>&copy; X</footer></body>"""
    assert html_extract.blocks(html_extract.parse(page)) == ["Head & line", "One two three", "Four bold", "Five six", "a", "b"]
    assert html_extract.blocks(html_extract.parse("plain <b>text</b>\n\n here")) == ["plain text here"]
    assert html_extract.blocks(html_extract.parse("<div>" * 3000 + "deep" + "</div>" * 3000)) == ["deep"]
    assert html_extract.blocks(html_extract.parse('<article><p class="search-results">a<h2 class="header">b</h2><p id="tags">c</p></article>')) == ["a", "b", "c"]
    deep = ["<div>" * 3000 + f"<p>text number {i}</p>" + "</div>" * 3000 for i in range(5)]
    assert html_extract.read(deep[1], html_extract.induce(deep)) == ["text number 1"]


def test_wrapper_leads_to_what_varies():
    """No article element and no telling name: the slot with the varying text is the content, whatever is constant in it."""
    line = "All rights to this text remain with the author."
    pages = [f"<body><div>Daily News of Everywhere, the long standing header of all pages</div><div><p>Story number {i} is about {i * 7}</p><p>{line}</p></div>"
             f"<div><a href=/>More {i} of this kind and a long list of links to it</a></div></body>" for i in range(6)]
    assert html_extract.read(pages[2], html_extract.induce(pages)) == ["Story number 2 is about 14", line]
    assert html_extract.induce(pages[:2] * 5) == {}  # two distinct pages only
    # without a wrapper the page's own marks decide
    assert html_extract.read("<body><div>x</div><article><p>y</p></article></body>", {}) == ["y"]


def test_wrappers_of_two_templates(spark):
    """Two templates on one host without article elements; a passage on few pages is content."""
    rows, want = [], {}
    for i in range(60):
        story, passage = f"Story number {i} is about {i * 7}", "A passage that some pages quote"
        if i % 10:
            quote = f"<p>{passage}</p>" if i < 30 else ""
            page = f"<body><div>Daily News of Everywhere</div><div><p>{story}</p>{quote}<p>Read more stories here</p></div></body>"
        else:
            quote = ""
            page = f"<body><table><tr><td>Market prices of today</td></tr><tr><td><h2>{story}</h2></td></tr></table><div>All rights with us</div></body>"
        rows.append((i, f"http://two.example/{i}", page))
        want[i] = "\n".join([story, *([passage] if quote else []), *(["Read more stories here"] if i % 10 else [])])
    got = html_extract.extract(spark, spark.createDataFrame(rows + rows[:1] * 40, "page_id long, url string, html string"))
    assert {r.page_id: r.text for r in got.collect()} == want


def test_optional_sibling_shifts_nothing():
    tree = lambda *kinds: html_extract._tree(html_extract.layout(html_extract.parse("".join(
        f"<div class={k}>{'<p>' if k in ('one', 'two') else ''}{k}</div>" for k in kinds))))
    a, b = tree("menu", "notice", "one", "legal"), tree("menu", "one", "legal")
    same, pairs = html_extract.tree_match(a, b)
    assert same == 4 and pairs == {0: 0, 1: 1, 2: 3, 3: 4}
    assert html_extract.tree_match(b, a)[0] == 4
    # classes and kinds of text settle ties only: order and number of pairs come first
    assert html_extract.tree_match(tree("x", "one"), tree("two", "y"))[0] == 3


def test_layouts_are_aligned_and_grow():
    page = lambda i, notice, n: ("<body><div class=top>Site</div>" + "<div class=notice>We moved</div>" * notice
                                 + f"<section><h1>Title {i}</h1><p>Long story {i * 31} with words of its own</p></section>" + "<div class=c>reply</div>" * n + "<footer>f</footer></body>")
    pages = [page(i, i % 3 == 0, 3 + i % 4) for i in range(12)]
    regions = html_extract.induce(pages)
    assert len(regions) == 2  # runs of equal neighbours are one node, so the number of replies makes no layout
    for i, p in enumerate(pages):
        assert html_extract.read(p, regions) == [f"Title {i}", f"Long story {i * 31} with words of its own"]


def test_wrapper_decides_on_tables(spark):
    """Without article elements and class names the wrappers find the same texts."""
    pages = [r for r in spark.read.parquet(f"{MIDDLE}/pages.parquet").collect() if r.html]
    bare = lambda h: re.sub(r' class="[^"]*"', "", h.replace("<article", "<div").replace("</article", "</div"))
    by_host = defaultdict(list)
    for r in pages:
        by_host[r.url.split("/")[2].lower()].append(r.html)
    seen = 0
    for every in by_host.values():
        regions = html_extract.induce([bare(h) for h in every])
        for h in every if regions else []:
            seen += 1
            assert html_extract.read(bare(h), regions) == html_extract.blocks(html_extract.parse(h))
    assert seen >= len(pages) / 2


def test_html_on_tables(spark):
    import html

    got = {r.page_id: r.text for r in html_extract.query(spark, SMALL).collect()}
    for r in spark.read.parquet(f"{SMALL}/pages.parquet").collect():
        inner = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        parts = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]*>", " ", x))).strip() for x in re.split(r"</?(?:p|h1)>", inner)]
        assert got[r.page_id] == "\n".join(p for p in parts if p)


def test_warc_round_trip(spark, tmp_path):
    pages = spark.createDataFrame([(5, "http://a/", "x" * 200), (3, "http://b/\r\nX: y", "x" * 200), (9, None, "x" * 200), (1, "u", None), (2, "u", ""), (4, "u", "é" * 60)],
                                  "page_id long, url string, html string")
    made = warc.write_archives(spark, pages, f"file://{tmp_path}/w")
    got = {r.page_id: (r.payload_bytes, r.record_type, r.refers_to, r.url) for r in warc.read_archives(spark, made).collect()}
    assert got == {5: (200, "revisit", 3, "http://a/"), 3: (200, "response", None, "http://b/X: y"), 9: (200, "revisit", 3, ""), 1: (0, "response", None, "u"),
                   2: (0, "response", None, "u"), 4: (120, "response", None, "u")}


def test_archive_format(tmp_path):
    import io
    import struct

    samples = [f"<html><body>page number {i} with shared words and a body of its own {i * 31}</body></html>".encode() * 3 for i in range(400)]
    book = warc.build_dictionary(samples)
    out = io.BytesIO()
    writer = warc.ArchiveWriter(out, book)
    records = [warc.record_bytes("response", i, f"http://h/{i}", s, "d", None) for i, s in enumerate(samples[:20])]
    for r in records:
        writer.add(r)
    data = out.getvalue()
    assert struct.unpack("<II", data[:8]) == (0x184D2A5D, len(book)) and data[8: 8 + len(book)] == book
    assert list(warc.read_archive(io.BytesIO(data))) == records
    with pytest.raises(ValueError):
        list(warc.read_archive(io.BytesIO(data[:-3])))
    bare = io.BytesIO()
    warc.ArchiveWriter(bare, b"").add(records[0])
    assert list(warc.read_archive(io.BytesIO(bare.getvalue()))) == records[:1] and warc.build_dictionary([]) == b""


def test_url_intervals(spark):
    entries = spark.createDataFrame([("l", "A.example.com.", "2024-01-10", "add"), ("l", "a.example.com", "2024-02-01", "remove"), ("l", "a.example.com", "2024-03-01", "add"),
                                     ("l", "b.com/x", "2024-01-01", "add"), ("k", "b.com", "2024-01-05", "add"), ("k", "b.com", "2024-01-05", "remove"), (None, "b.com", "2023-01-01", "add"),
                                     ("l", None, "2023-01-01", "add"), ("l", "c.com", None, "add"), ("l", "c.com", "2023-01-01", None)],
                                    "list_name string, pattern string, listed_on string, action string").selectExpr("list_name", "pattern", "cast(listed_on AS date) AS listed_on", "action")
    captures = [(1, "http://x.a.example.com:80/p?q", "2024-01-09"), (2, "http://x.A.example.com./p", "2024-01-10"), (3, "https://a.example.com", "2024-02-01"), (4, "https://u@a.example.com/", "2024-03-05"),
                (5, "http://b.com/x/y", "2024-02-02"), (6, "http://b.com/xy", "2024-02-02"), (7, None, "2024-02-02"), (8, "http://b.com/x", None), (9, "nonsense", "2024-02-02"), (10, "http://c.com/", "2024-02-02")]
    frame = spark.createDataFrame(captures, "page_id long, url string, d string").selectExpr("page_id", "url", "cast(d AS date) AS fetched_on")
    got = {r.page_id for r in url_filter.judge(spark, frame, entries).collect() if r.blocked}
    assert got == {2, 4, 5}


def test_url_query_is_native(spark):
    from pyspark.sql import DataFrame

    df: DataFrame = url_filter.query(spark, SMALL)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def test_mix_stays_near_targets(spark):
    docs = spark.createDataFrame([(i, "w " * (i % 17 + 1), f"s{i % 5}" if i % 11 else None) for i in range(4000)], "doc_id long, text string, source string")
    got = mixing.mix_plan(spark, docs).toPandas()
    assert (got.taken <= 2 * got["size"]).all()
    for _, g in got.groupby("source_size"):
        assert abs(g.taken.sum() - g.target.iloc[0]) <= 17
    assert abs(got.drop_duplicates("source_size").target.sum() - 1.5 * got["size"].sum()) < 1e-6
    again = mixing.mix_plan(spark, docs.repartition(7)).toPandas()
    assert got.sort_values("doc_id").taken.tolist() == again.sort_values("doc_id").taken.tolist()
    assert mixing.mix(spark, docs).count() == got.copies.sum()


def test_targets_hold_sources_at_their_cap(spark):
    sizes = spark.createDataFrame([("=a", 100), ("=b", 1000), ("=c", 10), ("~", 50)], "src string, source_size long")
    got = {r.src: r.target for r in mixing.targets(sizes).collect()}
    assert sum(got.values()) == pytest.approx(1.5 * 1160) and got["=a"] == 200 and all(got[s] <= 2 * n + 1e-9 for s, n in (("=a", 100), ("=b", 1000), ("=c", 10), ("~", 50)))
