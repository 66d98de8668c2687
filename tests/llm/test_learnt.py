"""Near duplicates, neighbours, extraction, toxicity, packing, language model and the pipeline."""

import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from scc_engine.llm import html_extract, language_model, linking, near_dedup, neighbours, packing, toxicity
from scc_engine.llm.queries import tokenizer_path


def components_by_hand(texts):
    def grams(t):
        w = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "").replace("\x85", "y").split(" ")
        w = [x for x in w if x]
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    sets, root = [grams(t) for t in texts], list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            common = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * common >= 75 * (len(sets[i]) + len(sets[j]) - common):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [(i, len(sets[i]), find(i)) for i in range(len(texts))]


def test_near_dedup_shuffles_few_texts_that_are_not_wanted(spark):
    docs = spark.createDataFrame([(i, f"text {i}") for i in range(3000)] + [(None, "none"), (7, "again")], "doc_id bigint, text string")
    wanted = spark.createDataFrame([(i, i, b"") for i in range(0, 3000, 7)] + [(9000, None, b"")], "nid bigint, rep bigint, digest binary")
    rows = near_dedup.likely(docs, wanted)
    assert rows.columns == ["doc_id", "text"]
    left = [tuple(r) for r in rows.collect()]
    assert {i for i, _ in left} >= {*range(0, 3000, 7), None} and (7, "again") in left and (None, "none") in left
    assert len(left) == len(set(left)) < 520 and len(near_dedup.likely(docs, wanted, 64).collect()) == 3002
    assert near_dedup.likely(docs, wanted.limit(0)).isEmpty()


def test_near_dedup_shuffles_few_sets_that_are_not_wanted(spark):
    sets = spark.createDataFrame([(i, bytes([i % 256])) for i in range(3000)], "nid bigint, set binary")
    wanted = spark.createDataFrame([(1, i) for i in range(0, 3000, 7)] * 2, "cell bigint, nid bigint")  # more than once each
    rows = near_dedup.likely(sets, wanted, row="nid", want="nid")
    assert rows.columns == ["nid", "set"]
    left = [r.nid for r in rows.collect()]
    assert {*left} >= {*range(0, 3000, 7)} and len(left) == len({*left}) < 520


@pytest.mark.parametrize("small", [2, 24])
def test_near_duplicates_against_all_pairs(make, small):
    rng = random.Random(3)
    word = lambda: f"w{rng.randrange(4000)}"
    shared = [word() for _ in range(40)]
    texts = ["", None, "  ", "a b", "A B", "a b c", "same five words in here", "Same five words in here"]
    for _ in range(40):
        base = [word() for _ in range(rng.randrange(20, 120))]
        texts.append(" ".join(base))
        for _ in range(rng.randrange(4)):
            copy = list(base)
            for _ in range(rng.randrange(4)):
                copy[rng.randrange(len(copy))] = word()
            texts.append(" ".join(copy))
        texts.append(" ".join([*shared, *(word() for _ in range(30))]))
    group = [word() for _ in range(300)]
    for i in range(60):
        copy = list(group)
        copy[i * 5] = f"own{i}"
        texts.append(" ".join(copy))
    got = near_dedup.near_duplicates(make(texts), small=small).select("doc_id", "n_shingles", "component_id").collect()
    assert sorted(map(tuple, got)) == components_by_hand(texts)


def drifting_families(families, versions, seed):
    """Of each family near copies of a text, `versions` that each have it and a passage that all have, and for each of those one without its start."""
    rng, texts = random.Random(seed), []
    passage = [f"p{i}" for i in range(110)]
    for f in range(families):
        word = lambda: f"f{f}w{rng.randrange(10**6)}"  # noqa: B023, E731
        base = [word() for _ in range(300)]
        for _ in range(3 * versions):
            copy = list(base)
            copy[rng.randrange(len(copy))] = word()
            texts.append(" ".join(copy))
        for _ in range(versions):
            longer = base + passage + [word() for _ in range(8)]
            texts += [" ".join(longer), " ".join(longer[98:])]
    return texts


def test_near_duplicates_of_drifting_versions(make):
    texts = drifting_families(4, 8, 4)
    got = near_dedup.near_duplicates(make(texts), small=2).select("doc_id", "n_shingles", "component_id").collect()
    assert sorted(map(tuple, got)) == components_by_hand(texts)


@pytest.mark.parametrize("whole", [0, None])
def test_near_duplicates_with_a_common_passage_do_not_go_down_the_trees(make, monkeypatch, whole):
    passage = [f"p{i}" for i in range(120)]
    texts = [" ".join([*passage, *(f"w{i}x{j}" for j in range(60))]) for i in range(150)]
    texts += [t.replace("p7 ", "other ") for t in texts[:10]]
    made, down = [], near_dedup.descend

    def counted(members):
        rows = down(members)
        made.append(rows.count())
        return rows

    monkeypatch.setattr(near_dedup, "descend", counted)
    how = {} if whole is None else {"whole": whole}
    got = near_dedup.near_duplicates(make(texts), **how).select("doc_id", "n_shingles", "component_id").collect()
    assert sorted(map(tuple, got)) == components_by_hand(texts)
    assert sum(made) == 0 if whole is None else sum(made) > len(texts)


def test_a_whole_group_makes_no_more_rows_than_a_level(spark):
    n = near_dedup.WHOLE
    group = spark.range(n).selectExpr("1L AS group", "id AS nid", "id AS comp")
    assert near_dedup.cells(group, group).count() <= near_dedup.BRANCHES * n


@pytest.mark.parametrize(("block", "chunk"), [(3, 4), (256, 8192)])
def test_cells_join_what_all_pairs_join(spark, block, chunk):
    rng = random.Random(9)
    base = list(range(40))
    sets = [sorted({*rng.sample(base, rng.randrange(20, 41)), *rng.sample(range(100, 130), rng.randrange(9))}) for _ in range(60)]
    held, passing = [i for i in range(60) if i % 3], [i for i in range(60) if i % 2]
    rows = lambda ids, g: [(g, i, i) for i in ids]
    frame = lambda ids: spark.createDataFrame(rows(ids, 1) + rows(ids[:5], 2), "group bigint, nid bigint, comp bigint")
    full = spark.createDataFrame([(i, np.array(s, dtype=np.uint64).tobytes()) for i, s in enumerate(sets)], "nid bigint, set binary")
    got = near_dedup.compare_blocks(near_dedup.cells(frame(held), frame(passing), block, chunk).join(full, "nid"), 75).collect()
    links = {(i, j) for i in held for j in passing if i != j and 100 * len({*sets[i]} & {*sets[j]}) >= 75 * len({*sets[i]} | {*sets[j]})}
    assert {(r.a, r.b) for r in got} <= links and links

    def joined(pairs):
        root = list(range(60))
        find = lambda x: x if root[x] == x else find(root[x])
        for x, y in pairs:
            a, b = find(x), find(y)
            root[max(a, b)] = min(a, b)
        return [find(x) for x in range(60)]

    assert joined((r.a, r.b) for r in got) == joined(links)


def test_near_duplicates_of_nothing_and_of_repeated_rows(make):
    assert near_dedup.near_duplicates(make([])).count() == 0
    rows = make([(1, "a b c d e f"), (1, "a b c d e f"), (0, "a b c d e f"), (None, "a b c d e f"), (7, "q")])
    assert sorted((r.component_id for r in near_dedup.near_duplicates(rows).collect()), key=str) == [0, 0, 0, 0, 7]
    assert sorted(r.doc_id for r in near_dedup.keep_one(rows).collect()) == [0, 7]


def test_components_of_a_chain_and_a_star(spark):
    links = [(i, i + 1) for i in range(30)] + [(100, x) for x in range(101, 150)] + [(7, 7), (149, 100)]
    got = {r.node: r.root for r in linking.components(spark.createDataFrame(links, "a bigint, b bigint")).collect()}
    assert got == {i: 0 for i in range(31)} | {i: 100 for i in range(100, 150)}


def exact_neighbours(vectors, queries, k):
    ids = sorted(vectors)
    return {q: [i for _, i in sorted((-float((np.array(vectors[q]) * np.array(vectors[i])).sum()), i) for i in ids if i != q)[:k]] for q in queries}


def test_neighbours_of_a_small_table_are_exact(spark):
    rng = np.random.default_rng(1)
    vectors = {i: rng.normal(size=6).astype(np.float32).tolist() for i in range(150)}
    for i in range(60, 100):
        vectors[i] = vectors[60]
    rows = [(i, v) for i, v in vectors.items()] + [(200, None), (220, [0.0] * 6), (240, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (260, [float("nan")] * 6), (280, [float("inf")] * 6), (300, [1.0])]
    frame = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").withColumn("rank", F.lit("clash"))
    got = neighbours.nearest_neighbours(frame, k=5).collect()
    want = exact_neighbours({i: np.array(v, dtype=float) for i, v in vectors.items()}, range(0, 150, 20), 5)
    found = {q: [r.vec_id for r in sorted(got, key=lambda r: r["rank"]) if r.query_id == q] for q in want}
    assert found == want and {r.query_id for r in got} == set(want)
    assert neighbours.nearest_neighbours(frame.where("vec_id < 0")).count() == 0
    assert [r.vec_id for r in neighbours.nearest_neighbours(frame.where("vec_id IN (0, 1, 2)")).collect()] and neighbours.nearest_neighbours(frame.where("vec_id IN (0, 1, 2)")).count() == 2


def test_neighbours_by_descent_have_the_recall(spark):
    rng = np.random.default_rng(2)
    centres = rng.normal(size=(12, 16))
    vectors = {i: (centres[i % 12] + 0.4 * rng.normal(size=16)) * (1 + (i % 3)) for i in range(1500)}
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in vectors.items()], "vec_id bigint, embedding array<double>")
    how = neighbours.Settings(trees=3, leaf=128, degree=24, rounds=2, forward=20, backward=12, offer=12, beam=32, spread=12)
    got = neighbours.nearest_neighbours(frame, every=50, k=10, how=how).collect()
    want = exact_neighbours(vectors, range(0, 1500, 50), 10)
    hits = sum(r.vec_id in want[r.query_id] for r in got)
    assert hits >= 0.95 * 10 * len(want)


def test_around_has_no_row_for_each_neighbour(spark):
    graph = spark.createDataFrame([(i, [(i + k) % 9 for k in (1, 2, 3)], [0.5] * 3) for i in range(9)], neighbours.LISTS)
    rows = neighbours.around(graph, 0, 2, neighbours.Settings(forward=2, backward=1))
    got = {r.nid: set(r.ids) for r in rows.collect()}
    assert all({(i + 1) % 9, (i + 2) % 9} <= got[i] and len(got[i]) == 3 and got[i] <= {(i + k) % 9 for k in (-2, -1, 1, 2)} for i in range(9))
    assert not any(x in rows._jdf.queryExecution().toString() for x in ("Window", "Generate"))


PAGE = """<!doctype html><html><head><title>T</title><script>var a="<p>no</p>"</script></head><body><header><h1>Site</h1></header>
<nav><a href=/a>Menu, one, two</a></nav><div class="cookie-notice">We use cookies, many, of them, all the time, really.</div>
<article><header><h1>Head&amp;line</h1></header><p>First, paragraph   with
 <b>bold<br>text</b>, and more of it.<p>Second &eacute; one, unclosed, with commas, enough to count.
<ul><li>item one<li>item two</ul><div class="ad">Buy, now, please, do.</div><form>Name, please</form><section class="comments"><p>Great, post, all.</p></section></article>
<aside>Side, bar</aside><footer>Foot, er</footer></body>"""


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (PAGE, "Head&line\nFirst, paragraph with bold text, and more of it.\nSecond é one, unclosed, with commas, enough to count.\nitem one\nitem two"),
        (None, ""),
        ("", ""),
        ("plain text only", "plain text only"),
        ("<nav>only menu</nav>", ""),
        ("<div><div><p>one, two, three</p><p>four</p></div><div class='sidebar'><p>five, six</p></div></div>", "one, two, three\nfour"),
        ("<p>a<!-- hidden --> b</p><!-- open", "a b"),
        ("<div>" * 3000 + "deep, text" + "</div>" * 3000, "deep, text"),
    ],
)
def test_main_text(page, text):
    assert html_extract.main_text(page) == text


LONG = "A sentence of the article, with commas, that says what there is to say of it, at some length. " * 3


@pytest.mark.parametrize(
    "inner",
    [
        "<div class='table-responsive'><p>{}</p></div>",
        "<div class='elementor-widget-text-editor'><p>{}</p></div>",
        "<div class='entry-header'><h1>{}</h1></div>",
        "<h2 class='section-header'>{}</h2>",
        "<section id='search-algorithms'><p>{}</p></section>",
        "<h2 id='related-work'>{}</h2>",
        "<h2 id='social-impact'>{}</h2>",
    ],
)
def test_main_text_keeps_text_with_a_marked_name(inner):
    own = "Legal background" if "<h" in inner else LONG.strip()
    assert html_extract.main_text(f"<article>{inner.format(own)}<p>{LONG}</p></article>").split("\n") == [own, LONG.strip()]


def test_main_text_of_a_page_that_is_all_marked():
    assert html_extract.main_text("<div class='sidebar'><p>one, two, three</p></div>") == "one, two, three"


def test_extract_rows(spark):
    pages = spark.createDataFrame([(1, "u", PAGE, "x"), (1, "u", PAGE, "x"), (2, None, None, "x")], "page_id bigint, url string, html string, text string")
    assert sorted((r.page_id, len(r.text) > 0) for r in html_extract.extract(pages).collect()) == [(1, True), (1, True), (2, False)]


def test_toxicity_learns_words_and_never_sees_held_out_labels(spark, make):
    rng = random.Random(5)
    bad = ["vilename", "grossword"]
    texts, labels = [], []
    for i in range(1500):
        w = [f"w{rng.randrange(300)}" for _ in range(rng.randrange(5, 60))]
        toxic = i % 6 == 0
        if toxic:
            w[rng.randrange(len(w))] = rng.choice(bad)
        texts.append(" ".join(w))
        labels.append((i, int(toxic)))
    texts += [None, ""]
    frame = spark.createDataFrame(labels, "doc_id bigint, toxic int")
    rows = {r.doc_id: r for r in toxicity.toxicity(make(texts), frame).collect()}
    assert len(rows) == 1502
    assert all(rows[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i in rows)
    held = [i for i in range(1500) if rows[i].held_out]
    assert np.mean([rows[i].predicted == labels[i][1] for i in held]) > 0.97
    flipped = frame.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert {r.doc_id: r.score for r in toxicity.toxicity(make(texts), flipped).collect()} == {i: r.score for i, r in rows.items()}
    none = toxicity.toxicity(make(["a", None]), frame.where("doc_id < 0")).collect()
    assert [r.score for r in none] == [0.5, 0.5]


def test_ftrl_is_sparse():
    rng = np.random.default_rng(0)
    examples = [np.unique(rng.integers(0, 2**12, size=30)).astype(np.uint32) for _ in range(400)]
    labels = np.array([float(7 in e) for e in examples])
    examples = [np.append(e, 4000).astype(np.uint32) if y else e for e, y in zip(examples, labels)]
    index, weight, _ = toxicity.ftrl(examples, labels, bits=12)
    assert len(index) < 200 and all(np.isfinite(weight))


def test_completions_are_perfect_where_they_can_be():
    counts = {3: 2, 5: 1, 9: 1, 11: 4}
    assert sum(packing.completions(17, sorted(counts), counts, 400)) == 17
    assert packing.completions(2, sorted(counts), counts, 400) == []


def test_bin_completion_is_near_the_bound():
    rng = random.Random(2)
    histogram = Counter(min(4096, int(rng.lognormvariate(6, 1)) + 1) for _ in range(5000))
    fillings = packing.bin_completion(histogram)
    used = Counter()
    for filling, times in fillings:
        assert sum(filling) <= 4096
        for x in filling:
            used[x] += times
    assert used == histogram
    assert sum(t for _, t in fillings) <= -(-sum(k * n for k, n in histogram.items()) // 4096) + 1


@pytest.mark.parametrize("n", [1, 5])
def test_bin_completion_without_short_pieces(n):
    histogram = {x: n for x in [*range(1590, 1601), *range(1496, 1507)]} | {1000: 11 * n}
    found = packing.bin_completion(histogram)
    used = Counter()
    for filling, times in found:
        assert sum(filling) <= 4096
        for x in filling:
            used[x] += times
    assert used == histogram and sum(t for _, t in found) == 11 * n == packing.lower_bound(histogram)


def test_bin_completion_branches_between_fillings():
    rng = random.Random(6)
    for _ in range(60):
        histogram = Counter(rng.randrange(3, 14) for _ in range(9))
        pieces = sorted(histogram.elements(), reverse=True)

        def fits(rooms, at):
            if at == len(pieces):
                return True
            return any(fits(rooms[:i] + (r - pieces[at],) + rooms[i + 1 :], at + 1) for i, r in enumerate(rooms) if r >= pieces[at] and r not in rooms[:i])

        fewest = next(k for k in range(1, 10) if fits((20,) * k, 0))
        found = packing.bin_completion(histogram, 20)
        assert sum(t for _, t in found) == fewest >= packing.lower_bound(histogram, 20)
        assert Counter(x for f, t in found for x in f * t) == histogram and all(sum(f) <= 20 for f, _ in found)


def test_packing_round_trip(make):
    from tokenizers import Tokenizer

    path = tokenizer_path()
    real = Tokenizer.from_file(path)
    texts = ["", None, "hello world", "Ünïcode’s  TEST\x1cit's", "a<|endoftext|>b", "word " * 9000, "x", "x", "ΑΣ ΟΔΟΣ"] + [f"doc {i} " * i for i in range(60)]
    packed = packing.pack_documents(make(texts), path, with_ids=True)
    rows = packed.collect()
    by_doc = {}
    for r in sorted(rows, key=lambda r: r.piece):
        assert r.length == len(r.ids) <= 4096 and r.start == r.piece * 4096
        assert zlib.crc32(np.array(r.ids, dtype="<u4").tobytes()) == r.ids_crc32
        by_doc.setdefault(r.doc_id, []).extend(r.ids)
    for i, t in enumerate(texts):
        assert by_doc[i] == [*real.encode(t or "", add_special_tokens=False).ids, 1]
    for r in packing.sequences(packed).collect():
        mine = sorted((x.offset, x.length) for x in rows if x.sequence_id == r.sequence_id)
        assert [o for o, _ in mine] == r.bounds and len(r.ids) == sum(n for _, n in mine) <= 4096
        assert all(a + n == b for (a, n), (b, _) in zip(mine, mine[1:])) and mine[0][0] == 0
    assert packing.pack_documents(make([]), path).count() == 0


def test_language_scores_against_python(make):
    rng = random.Random(8)
    texts = [" ".join(rng.choice(["the", "The", "of", "and", f"r{rng.randrange(60)}"]) for _ in range(rng.randrange(1, 30))) for _ in range(200)] + ["", None, "never　seen", "the", "the"]
    rows = {r.doc_id: r for r in language_model.language_scores(make(texts), own_words=8, sent_words=20).collect()}
    low = lambda t: "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
    tokens = [[*filter(None, low(t).replace("\t", " ").split(" ")), None] for t in texts]
    held = [zlib.crc32(str(i).encode()) % 7 == 2 for i in range(len(texts))]
    counts = Counter(w for t, h in zip(tokens, held) if not h for w in t)
    n, v = sum(counts.values()), len(counts)
    for i, t in enumerate(tokens):
        r = rows[i]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[i], len(t), sum(counts[w] > 0 for w in t), n)
        assert r.base_score == pytest.approx(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in t), abs=1e-6)
        assert r.score < 0
    assert sum(r.score for r in rows.values() if r.held_out) > sum(r.base_score for r in rows.values() if r.held_out)


def test_language_model_is_normalised():
    pairs = np.random.default_rng(1).poisson(3, size=(30, 30)).astype(float)
    table = language_model.train_network(pairs, width=8, epochs=30)
    assert np.allclose((10.0 ** table.astype(float)).sum(axis=1), 1, atol=1e-4)
    skewed = np.eye(30) * 50 + 1
    assert np.mean(np.argmax(language_model.train_network(skewed, width=24, epochs=80, batch=8), axis=1) == np.arange(30)) > 0.9


def test_language_model_of_nothing(make):
    only_held = [(i, "a b") for i in range(60) if zlib.crc32(str(i).encode()) % 7 == 2]
    rows = language_model.language_scores(make(only_held)).collect()
    assert len(rows) == len(only_held) and all(r.train_tokens == 0 and r.base_score == 0 and r.n_known == 0 for r in rows)
    assert language_model.language_scores(make([])).count() == 0


def test_pipeline_stages(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns = docs.columns
    for name, step in corpus_pipeline.STAGES[:-1]:
        after = step(spark, docs, small)
        assert after.columns == columns, name
        rows = after.collect()
        assert 0 < len(rows), name
        if name in ("toxicity", "near_dedup"):
            assert {r.doc_id for r in rows} <= {r.doc_id for r in docs.collect()}
        if name == "line_dedup":
            assert len(rows) == docs.count()
        docs = spark.createDataFrame(rows, after.schema)
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, small).collect()
    assert Counter(r.doc_id for r in packed if r.piece == 0) == Counter(r.doc_id for r in docs.collect())


def test_pipeline_stages_take_empty_tables(spark, small, make):
    empty = make([]).select("doc_id", "text", "lang", "source", "n_chars")
    for name, step in corpus_pipeline.STAGES:
        assert step(spark, empty, small).count() == 0, name
