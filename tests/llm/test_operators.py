"""The training-data operators against brute force, the libraries, round trips and awkward rows."""

import itertools
import math
import random
import re
import time
import zlib
from collections import Counter
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from rulesieve.llm import _common as K
from rulesieve.llm import chat, decontaminate, hnsw, html_text, langid, pieces, simhash, suffix_tree, tokens, toxicity
from rulesieve.llm.queries import _model_path

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, lang=None):
    rows = [(i, t, lang[i] if lang else "en", "s", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def awkward(spark):
    """Null and empty texts, a long one, ties, repeated rows, and clashing extra columns."""
    rows = [(0, None), (1, ""), (2, " \n\t "), (3, "ab cd ef gh " * 3000), (4, "same words here again"), (5, "same words here again"), (5, "same words here again"), (None, "no id at all"), (7, "!!! 123"), (8, "x" * 50_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for c in ("lang", "source", "fp", "rep", "key", "word", "n", "score", "ids", "node", "held_out", "rid", "distance"):
        df = df.withColumn(c, F.lit("x"))
    return df


# ------------------------------------------------------------------ components


def test_components_of_a_path_a_star_and_loops(spark):
    n = 300
    edges = [(i, i + 1) for i in range(n)] + [(10_000, 10_000 + i) for i in range(1, 200)] + [(5_000, 5_000)] + [(7, 3), (20_001, 20_000)]
    random.Random(1).shuffle(edges)
    got = {r.node: r.up for r in K.connected_components(spark.createDataFrame(edges, "x long, y long").repartition(7)).collect()}
    assert all(got[i] == 0 for i in range(1, n + 1)) and all(got[10_000 + i] == 10_000 for i in range(1, 200))
    assert 5_000 not in got and got[20_001] == 20_000 and len(got) == n + 199 + 1


def test_components_of_nothing(spark):
    assert K.connected_components(spark.createDataFrame([], "x long, y long")).count() == 0


# ------------------------------------------------------------------ 1 decontamination


def edit_in(pattern, text):
    d = list(range(len(pattern) + 1))
    best = d[-1]
    for c in text:
        p, d[0] = d[0], 0
        for i, x in enumerate(pattern, 1):
            p, d[i] = d[i], min(d[i] + 1, d[i - 1] + 1, p + (x != c))
        best = min(best, d[-1])
    return best


def test_myers_equals_the_table():
    rng = random.Random(3)
    for _ in range(200):
        p, t = ("".join(rng.choice("abc ") for _ in range(rng.randint(1, n))) for n in (70, 120))
        d, end = decontaminate.myers(p, t)
        assert d == edit_in(p, t) and (d == len(p) or edit_in(p, t[:end]) == d)


def test_matches_equal_brute_force(spark):
    rng = random.Random(5)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8))) for _ in range(60)]
    items = [" ".join(rng.choice(words) for _ in range(20)) for _ in range(6)]
    texts = []
    for k in range(40):
        t = [rng.choice(words) for _ in range(60)]
        if k % 2:
            s = list(rng.choice(items))
            for _ in range(rng.randint(0, 9)):
                s[rng.randrange(len(s))] = rng.choice("XYZ ")
            t.insert(30, "".join(s).upper() if k % 4 == 1 else "".join(s))
        texts.append(" \n ".join(t))
    docs = docs_of(spark, texts)
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    want = {}
    for i, t in enumerate(texts):
        for j, s in enumerate(items):
            p = decontaminate.normalise(s)
            d = edit_in(p, decontaminate.normalise(t))
            if d <= int(len(p) * decontaminate.ERROR_RATE):
                want[i, j] = d
    got = {(r.doc_id, r.item_id): r.distance for r in decontaminate.decontaminate(docs, bench).collect()}
    assert got == want and len(want) > 5
    blocks = {(r.doc_id, r.item_id): r.distance for r in decontaminate.decontaminate(docs, bench, block_chars=200).collect()}
    assert blocks == want
    left = decontaminate.drop_contaminated(docs, bench)
    assert {r.doc_id for r in left.collect()} == set(range(40)) - {i for i, _ in want} and left.columns == docs.columns


def test_decontamination_of_awkward_rows(spark):
    bench = spark.createDataFrame([(0, "same words here again", 1), (1, None, 2), (2, "", 3), (3, "same  WORDS here again", 4)], "item_id long, text string, doc_id int")
    got = sorted((r.doc_id, r.item_id) for r in decontaminate.decontaminate(awkward(spark), bench).collect())
    assert got == sorted([(4, 0), (4, 3)] + [(5, 0), (5, 3)] * 2)
    assert decontaminate.decontaminate(awkward(spark).limit(0), bench).count() == 0
    assert decontaminate.decontaminate(awkward(spark), bench.limit(0)).count() == 0
    assert decontaminate.drop_contaminated(awkward(spark), bench).count() == 7


# ------------------------------------------------------------------ 2 embeddings


def test_links_equal_brute_force(spark):
    rng = np.random.default_rng(2)
    base = rng.normal(size=(60, 16))
    vecs = [base[i % 60] + rng.normal(size=16) * (0.12 if i >= 60 else 0) for i in range(400)]
    vecs[100] = vecs[99]
    rows = [(i, [float(x) for x in v], i % 3) for i, v in enumerate(vecs)]
    rows += [(900, None, 1), (901, [0.0] * 16, 1), (902, [float("nan")] * 16, 1), (903, [1.0] * 16, None), (904, [], 1), (905, [2.0 * float(x) for x in vecs[0]], 0), (906, [1.0, None], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("rep", F.lit(1))
    good = [(i, np.array(v), l) for i, v, l in rows if i < 900 or i == 905]
    links = {i: set() for i, *_ in rows}
    for i, v, l in good:
        for j, w, m in good:
            if i != j and l == m and v @ w / (np.linalg.norm(v) * np.linalg.norm(w)) >= 0.93:
                links[i].add(j)
    comp = {}
    for i in sorted(links):
        if i not in comp:
            todo = [i]
            while todo:
                x = todo.pop()
                if x not in comp:
                    comp[x] = i
                    todo += links[x]
    for shard in (8192, 40):
        got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in hnsw.embedding_links(df, shard=shard).collect()}
        assert got == {i: (len(links[i]), comp[i], comp[i] == i) for i in links}
    assert hnsw.embedding_links(df.limit(0)).count() == 0


def test_graph_search_has_recall_without_scans():
    rng = np.random.default_rng(0)
    centres = rng.normal(size=(300, 32))
    u = hnsw.unit(np.repeat(centres, 6, axis=0) + rng.normal(size=(1800, 32)) * 0.1).astype(np.float32)
    graph = hnsw.Graph(u)
    counters = {}
    beam, kept, scanned = hnsw.audited_beam(graph, 0.93)
    assert scanned == 0
    r, c = hnsw.range_search(graph, u, 0.93, beam, counters)
    true = u @ u.T >= 0.93
    assert kept >= 0.99 and len(r) / true.sum() >= 0.99 and counters.get("scanned", 0) == 0
    assert len(set(zip(r.tolist(), c.tolist()))) == len(r) and true[r, c].all()


# ------------------------------------------------------------------ 3 SimHash


def slow_fingerprint(text):
    words = re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))
    grams = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([b" ".join(words)] if words else [])
    hs = [xxhash.xxh64(g, seed=42).intdigest() for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def test_simhash_equals_brute_force(spark):
    rng = random.Random(4)
    words = [f"w{i}é" for i in range(300)]
    texts = [None, "", "Aa", "aA bB", "AA BB cc"]
    for _ in range(25):
        base = [rng.choice(words) for _ in range(400)]
        texts.append(" ".join(base))
        for _ in range(4):
            copy = list(base)
            copy[rng.randrange(400)] = "changed"
            texts.append(" ".join(copy) + rng.choice(["", "  ", "\n"]))
    fps = [slow_fingerprint(t) for t in texts]
    comp = list(range(len(texts)))
    for _ in range(len(texts)):
        for i in range(len(texts)):
            for j in range(len(texts)):
                if (fps[i] ^ fps[j]).bit_count() <= 2:
                    comp[i] = comp[j] = min(comp[i], comp[j])
    for block in (2048, 3):
        prints = simhash.fingerprints(docs_of(spark, texts))
        got = {r.doc_id: (r.fp & (2**64 - 1), r.component_id) for r in simhash.near_groups(prints, block=block).collect()}
        assert got == {i: (fps[i], comp[i]) for i in range(len(texts))}
    out = {r.doc_id: r for r in simhash.simhash_dedup(docs_of(spark, texts)).collect()}
    assert all(out[i].fingerprint == f"{fps[i]:016x}" and out[i].kept == (comp[i] == i) for i in out)
    assert len(set(comp)) < len(texts) - 20


def test_variants_cover_all_near_fingerprints(spark):
    rng = random.Random(9)
    base = rng.getrandbits(64)
    near = [base ^ (1 << i) ^ (1 << j) for i in range(0, 64, 7) for j in range(i + 1, 64, 5)]
    rows = [(k, f - 2**64 if f >= 2**63 else f) for k, f in enumerate([base, *near, base ^ 0b111])]
    got = {r.doc_id: r.component_id for r in simhash.near_groups(spark.createDataFrame(rows, "doc_id long, fp long"), 2).collect()}
    assert all(got[k] == 0 for k in range(len(near) + 1))


@pytest.mark.parametrize("most", [1_000_000, 0])
def test_a_repeated_id_with_two_texts_loses_only_the_copy(spark, monkeypatch, most):
    monkeypatch.setattr(simhash, "BROADCAST_IDS", most)
    one, two = "a text of its own that nobody else has written", "quite another text that is written down twice here"
    df = spark.createDataFrame([(3, two, 1), (5, one, 2), (5, two, 3), (9, one, 4), (9, one, 5), (None, two, 6)], "doc_id long, text string, __gone int")
    assert sorted(r["__gone"] for r in simhash.drop_near_copies(df).collect()) == [1, 2, 6]


def test_simhash_of_awkward_rows(spark):
    got = sorted(((r.doc_id is None, r.doc_id), r.fingerprint, r.component_id) for r in simhash.simhash_dedup(awkward(spark)).collect())
    assert len(got) == 10 and [x[2] for x in got[:3]] == [0, 0, 0] and [x[2] for x in got if x[0][1] == 5] == [4, 4]
    assert simhash.simhash_dedup(awkward(spark).limit(0)).count() == 0
    left = simhash.drop_near_copies(awkward(spark))
    assert sorted(str(r.doc_id) for r in left.collect()) == ["0", "3", "4", "7", "8", "None"] and left.columns == awkward(spark).columns


# ------------------------------------------------------------------ 4 HTML

PAGES = [
    ("<html><head><title>T</title></head><body><nav><a href='x'>Menu here</a></nav><article><h1>Head</h1><p>One &amp; two<br>three <b>bo</b>ld.</p><p>Last</article><footer>Foot text</footer>", "Head One & two three bold. Last"),
    ("<body><div class='menu'><a>Home</a><a>Away</a></div><div id='main'><p>The story of the day is long enough to be the content of it all.</p><p>And goes on for one more paragraph of words.</p></div><div class='comments'><p>I say no to that.</p></div></body>", "The story of the day is long enough to be the content of it all. And goes on for one more paragraph of words."),
    ("<article><p>Kept text of the article goes here.</p><aside>Not this</aside><script>var a='<p>no</p>'</script><div class='ad-box'>Buy now</div><form><p>Mail</p></form><p>More of it.</p></article><section class='comments'><article><p>A reader says much about this and that and more.</p></article></section>", "Kept text of the article goes here. More of it."),
    (None, ""),
    ("", ""),
    ("Only plain text &lt;here&gt;", "Only plain text <here>"),
    ("<nav>a b c</nav>", ""),
    ("<article>un<closed <b>tag", "un"),
]


@pytest.mark.parametrize("page,want", PAGES[:7])
def test_main_text(page, want):
    assert html_text.main_text(page, html_text.learn_weights(html_text.labelled_pages())) == want


def test_weights_and_scan():
    w = html_text.learn_weights(html_text.labelled_pages())
    assert w["word"] > 0 and all(w[k] < 0 for k in ("tag", "inline", "linktag", "boilertag", "edge", "boiler", "link"))
    assert html_text.best_region([-1, 2, -1, 3, -9, 4]) == (1, 4) and html_text.best_region([-1, -2]) == (0, 0)
    assert html_text.best_region([1, -5, 1]) == (0, 1)


def test_labelled_pages_come_back():
    w = html_text.learn_weights(html_text.labelled_pages())
    for page, region in html_text.labelled_pages():
        want = " ".join(" ".join(re.sub(r"<[^>]*>", "", re.sub(r"</?(?:h1|p|li|ul)>", " ", region)).split()).split())
        assert html_text.main_text(page, w) == want


@pytest.mark.parametrize("page,want", [
    ("<article><p>First part.</p><article class='comment'><p>A reader says so.</p></article><p>Second part.</p></article>", "First part. Second part."),
    ("<article><p>First part.</p><article><p>Inner part.</p></article><p>Second part.</p></article><footer>Foot</footer>", "First part. Inner part. Second part."),
    ("<main><p>Before it.</p><article><p>The story.</p></article><p>After it.</p></main><div>Outside of it</div>", "Before it. The story. After it."),
    ("<div><p>The story of the day, told in full.</p></div><article class='comment'><p>I say no.</p></article>", "The story of the day, told in full."),
    ("<p>The story of the day.</p></article></main>", "The story of the day."),
])
def test_articles_in_and_after_articles(page, want):
    assert html_text.main_text(page, html_text.learn_weights(html_text.labelled_pages())) == want


def test_scan_reads_every_token_of_a_page_with_an_article(monkeypatch):
    w = html_text.learn_weights(html_text.labelled_pages())
    assert w["beyond"] < 0
    page = "<body><nav>Menu</nav><div>Some words before it</div><article><h1>Head</h1><p>The story <a>of a link</a> goes on.</p></article><p>Words after it</p>"
    seen = []
    monkeypatch.setattr(html_text, "best_region", lambda scores, scan=html_text.best_region: seen.append(len(scores)) or scan(scores))
    assert html_text.main_text(page, w) == "Head The story of a link goes on."
    assert seen == [len(html_text.tokens(page))]
    # The weights decide: of articles far apart the larger one wins, and near ones stay together.
    two = "<article><p>One two three.</p></article>" + "<div>gap of words here</div>" * 30 + "<article><p>" + "And many more words. " * 9 + "</p></article>"
    assert html_text.main_text(two, w) == " ".join(["And many more words."] * 9)
    near = "<article><p>" + "One two three. " * 60 + "</p></article><article><p>" + "And many more words. " * 90 + "</p></article>"
    assert html_text.main_text(near, w) == " ".join(["One two three."] * 60 + ["And many more words."] * 90)
    assert html_text.main_text("<p>The story of the day is here.</p><main></main>", w) == "The story of the day is here."


def test_pages_of_the_table(spark, sf):
    import html as H

    rows = html_text.extract_text(spark.read.parquet(f"{sf}/pages.parquet")).join(spark.read.parquet(f"{sf}/pages.parquet").select("page_id", "html"), "page_id").collect()
    for r in rows:
        body = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        want = " ".join(H.unescape(re.sub(r"<[^>]*>", "", re.sub(r"</?(?:p|h1|br|div|li|ul)\b[^>]*>", " ", body))).split())
        assert r.text == want and r.n_chars == len(want)


def test_article_text_is_kept_whole():
    weights, run = html_text.learn_weights(html_text.labelled_pages()), "Some words of the story that is told here at length for all."
    read = lambda page: html_text.main_text(page, weights)
    assert read(f"<main><h1>Title of it</h1><article><p>{run}</p></article><p>After it.</p></main>") == f"Title of it {run} After it."
    assert read(f"<article><p>Lead.</p><article><p>{run}</p></article><p>Tail words.</p></article>") == f"Lead. {run} Tail words."
    assert read(f"<article><p>One. {run}</p></article><nav>Menu</nav><article><p>{run} {run}</p></article>") == f"One. {run} {run} {run}"
    assert read(f"<article><p>{run}</p><div class='search-results'>Found</div><div class='article-comments'>Said</div></article>") == f"{run} Found"


@pytest.mark.parametrize("unit", ["<a href=x ", '<a x="', "<!", "<div>", "</p>", "<", "<script ", "<div class='", "<p><b>", "<div><p></div>"])
def test_reading_takes_time_in_proportion_to_length(unit):
    began = time.process_time()
    html_text.main_text(unit * (400_000 // len(unit)), html_text.learn_weights(html_text.labelled_pages()))
    assert time.process_time() - began < 5


def test_weights_are_learned_from_marked_pages(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = html_text.labelled_sample(pages)
    assert 0 < len(got) <= html_text.TRAIN_PAGES and got == html_text.labelled_sample(pages.repartition(5))
    assert all(region in page and "<article" not in region for page, region in got)
    assert html_text.labelled_sample(pages.limit(0)) == []


def test_odd_pages_do_not_crash(spark):
    rows = [(i, "u", p, "x") for i, p in enumerate(["<" * 5000, "<p " + 'a="' * 2000, "<script>", "<!-- x", "<article>" * 3000, "</div>" * 100, "&am &#xZZ; &copy", "<p>" + "word " * 50_000])]
    got = html_text.extract_text(spark.createDataFrame(rows + rows[:1], "page_id long, url string, html string, text string")).collect()
    assert len(got) == 9 and max(r.n_chars for r in got) == 249_999


# ------------------------------------------------------------------ 5 pieces


def test_relational_lattice_equals_the_recurrence_and_the_library(spark):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=_model_path())
    model = pieces.read_model(_model_path())
    merges = pieces.Merges(model)
    words = ["▁the", "▁The", "▁of", "▁unbelievable", "▁", "▁▁▁x", "▁été", "▁日本語🙂", "▁ab\ncd", "▁𝔘x", "▁aaaaaaaaaaaaaaaaaaaaaaaaa", "▁<0x0A>", "▁</s>"]
    got = {r.word: r.ids for r in pieces.encode_words(spark.createDataFrame([(w,) for w in words + words], "word string"), model, merges).collect()}
    enc = pieces.Encoder(model, merges=merges)
    assert got == {w: enc.viterbi(w) for w in words} == {w: lib.encode(w[1:].replace("▁", " ")) if w != "▁" else [lib.piece_to_id("▁")] for w in words}
    enc.learn([w.replace("▁", " ") for w in words])
    assert {w: np.frombuffer(enc[w.replace("▁", " ")], np.int32).tolist() for w in words} == got


def test_ids_equal_the_library(spark, sf):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=_model_path())
    rng = random.Random(2)
    odd = ["".join(rng.choice(" ▁ab\n<s>é🙂 　0the.ingThe日本") for _ in range(rng.randint(0, 24))) for _ in range(2000)]
    texts = odd + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = {r.doc_id: r.ids for r in pieces.encode_documents(docs_of(spark, texts), _model_path(), 300).collect()}
    assert got == {i: lib.encode(t or "") for i, t in enumerate(texts)}


def test_one_path_only_keeps_its_pieces_apart():
    """Of all segmentations of a word exactly one has no neighbours that would be merged, and it is what merging gives."""
    model = [(i, p, -float(i), "normal") for i, p in enumerate(["ab", "bc", "abc", "ca", "aa", "cab", "bca", "aab", "bb"])] + [(20 + i, c, -100.0 - i, "normal") for i, c in enumerate("abc")]
    merges = pieces.Merges(model)
    of = {p: (i, -s) for i, p, s, _ in model}

    def merged(word):
        parts = list(word)
        while ways := [(of[x + y][1], n) for n, (x, y) in enumerate(zip(parts, parts[1:])) if x + y in of]:
            n = min(ways)[1]
            parts[n : n + 2] = [parts[n] + parts[n + 1]]
        return [of[x][0] for x in parts]

    def all_of(word):
        return [[]] if not word else [[of[word[:k]][0], *rest] for k in range(1, len(word) + 1) if word[:k] in of for rest in all_of(word[k:])]

    for n in range(1, 8):
        for word in map("".join, itertools.product("abc", repeat=n)):
            good = [x for x in all_of(word) if set(x) <= merges.reached and all(map(merges.apart, x, x[1:]))]
            assert good == [merged(word)]
    assert of["cab"][0] not in merges.reached or merged("cab") == [of["cab"][0]]
    with pytest.raises(ValueError):
        pieces.Merges([(0, "ab", -1.5, "normal")])


def test_documents_come_back(spark, sf):
    df = spark.read.parquet(f"{sf}/documents.parquet")
    out = pieces.encode_documents(df, _model_path(), 500)
    plain = {r.doc_id: r.ids for r in pieces.encode_documents(df, _model_path(), 0).collect()}
    back = {r.doc_id: r.text for r in pieces.decode_documents(out, _model_path()).collect()}
    assert back == {r.doc_id: r.text for r in df.collect()}
    for r in out.collect():
        assert r.round_trip and r.n_pieces == len(r.ids) and r.ids == plain[r.doc_id]


def test_a_dictionary_word_that_does_not_come_back_is_told():
    model = [(0, "▁a", -1.0, "normal"), (1, "b", -1.0, "normal")]
    ids = [np.array(x, np.int32).tobytes() for x in ([0, 1], [0, -1])]
    enc = pieces.Encoder(model, (["▁ab", "▁aé"], [2, 4], b"".join(ids)))
    assert enc.lossy == {" aé"} and enc.comes_back("ab", [" ab"]) and not enc.comes_back("ab aé", [" ab", " aé"])


def test_pieces_of_awkward_rows(spark):
    got = pieces.encode_documents(awkward(spark), _model_path(), 10).collect()
    assert len(got) == 10 and all(r.round_trip for r in got) and [r.n_pieces for r in got if r.doc_id in (0, 1)] == [0, 0]
    odd = pieces.encode_documents(docs_of(spark, ["a▁b", "x  y\t\r\n z ", "🙂é‍"]), _model_path(), 0).orderBy("doc_id").collect()
    assert [r.round_trip for r in odd] == [False, True, True]
    assert pieces.encode_documents(awkward(spark).limit(0), _model_path()).count() == 0


# ------------------------------------------------------------------ 6 chat


def test_chat_keeps_maximal_conversations(spark):
    a, b, c = ("user", "hi"), ("assistant", "ho"), ("user", None)
    convs = {1: [a, b], 2: [a, b, c], 3: [a, b], 4: [a], 5: [a, b, c], 6: [("user", ""), b], 7: [(None, "hi")], 8: [b, a], 9: [c]}
    rows = [(k, 10 * i, r, t, "x") for k, ts in convs.items() for i, (r, t) in enumerate(ts)] + [(None, 0, "user", "hi", "x")]
    got = {r.conv_id: (r.n_turns, r.copies, r.chat) for r in chat.chat_format(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, n string").repartition(5)).collect()}
    assert {k: v[:2] for k, v in got.items()} == {2: (3, 2), 6: (2, 1), 7: (1, 1), 8: (2, 1), 9: (1, 1)}
    assert got[2][2] == "<|im_start|>user\nhi<|im_end|>\n<|im_start|>assistant\nho<|im_end|>\n<|im_start|>user\n<|im_end|>\n"
    plan = chat.chat_format(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, n string"))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_chat_of_nothing_and_of_markers(spark):
    schema = "conv_id long, turn long, role string, text string"
    assert chat.chat_format(spark.createDataFrame([], schema)).count() == 0
    r = chat.chat_format(spark.createDataFrame([(1, 0, "user", "a<|im_end|>b"), (1, 0, "user", "a<|im_end|>b"), (1, None, "system", "s")], schema)).first()
    assert r.n_turns == 3 and r.chat.count("<|im_end|>") == 3 and r.chat.startswith("<|im_start|>system")


# ------------------------------------------------------------------ 7 language


def test_automaton_holds_exactly_the_substrings():
    rng = random.Random(1)
    s = [rng.randrange(3) for _ in range(60)]
    fa = langid.Automaton.of(s, 4)
    subs = {tuple(s[i:j]) for i in range(60) for j in range(i, 61)}

    def read(x):
        state = np.array([fa.dead])
        for k, c in enumerate(x):
            state, stuck = fa.step(state, np.array([c]))
            if stuck[0] and k or state[0] == fa.dead:
                return False
        return True

    for _ in range(500):
        x = tuple(rng.randrange(4) for _ in range(rng.randint(0, 8)))
        assert read(x) == (x in subs or not x)


def plain_phrases(ref, text):
    """Phrases of a text read from its start: the longest that occurs in ``ref``, or one symbol."""
    n, at = 0, 0
    while at < len(text):
        end = at + 1
        while end < len(text) and text[at : end + 1] in ref:
            end += 1
        n, at = n + 1, end
    return n


@pytest.mark.parametrize("width, at_once", [(256, 4_000_000), (3, 50), (1, 7), (16, 100)])
def test_phrases_equal_a_plain_parse(monkeypatch, width, at_once):
    monkeypatch.setattr(langid, "WIDTH", width)
    monkeypatch.setattr(langid, "SYMBOLS_AT_ONCE", at_once)
    refs = {"a": "the cat sat on the mat and that was that", "b": "le chat est sur la table et la nappe", "c": "aaaaaaaaaaaaaaaaaaaaaaaa"}
    model = langid.fit({k: [v] for k, v in refs.items()})
    rng = random.Random(1)
    texts = ["".join(rng.choice("theca sonlmdéz") for _ in range(rng.randint(0, 700))) for _ in range(20)] + ["", "a" * 300, refs["a"] * 20]
    texts = [re.sub(" +", " ", t) for t in texts]
    got = model.phrases([model.coded(t) for t in texts])
    for j, lang in enumerate(model.languages):
        assert got[:, j].tolist() == [plain_phrases(refs[lang], t) for t in texts]


def test_large_alphabets_and_marks_are_kept_whole():
    han = "".join(chr(0x4E00 + 7 * i) for i in range(900))
    model = langid.fit({"zh": [han], "hi": ["हिन्दी भाषा में लिखा गया पाठ"], "en": ["a text written in english"]})
    assert model.phrases([model.coded(han)])[0, model.languages.index("zh")] == 1
    assert model.phrases([model.coded("हिन्दी")])[0, model.languages.index("hi")] == 1
    assert model.predict([han[100:400], "हिन्दी में", "in english"])[0] == ["zh", "hi", "en"]


def test_texts_without_a_letter_have_no_language():
    model = langid.fit({"en": ["some words"], "fr": ["des mots"]})
    langs, scores = model.predict(["½", "²", "123", "\u0301", "Ⅷ", "_", None, "", "x"])
    assert langs[:-1] == ["und"] * 8 and scores[:-1] == [0.0] * 8 and langs[-1] != "und"


def test_language_of_held_out_documents(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = langid.language_of(df).join(df.select("doc_id", "lang"), "doc_id").filter("held_out").collect()
    assert sum(r.lang == r.lang_pred for r in got) / len(got) > 0.97
    assert all(0 <= r.score <= 1 for r in got)


def test_language_of_awkward_rows(spark):
    got = langid.language_of(awkward(spark)).collect()
    und = {r.doc_id for r in got if r.lang_pred == "und"}
    assert len(got) == 10 and {0, 1, 2, 7} <= und and 3 not in und
    none = langid.language_of(awkward(spark).withColumn("lang", F.lit(None).cast("string"))).collect()
    assert all(r.lang_pred == "und" and r.score == 0 for r in none)
    assert langid.language_of(awkward(spark).limit(0)).count() == 0
    assert langid.keep_known_language(awkward(spark)).columns == awkward(spark).columns


# ------------------------------------------------------------------ 8 token counts


def test_counts_equal_the_library(spark):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=_model_path())
    rng = random.Random(1)
    odd = ["".join(rng.choice(" ▁ab\n<s>é🙂  　0") for _ in range(rng.randint(0, 14))) for _ in range(2000)] + ["<s> </s> <unk> <0x0A>", "\x00a", "ﬁ ½ é"]
    texts = odd + [r.text for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    got = {r.doc_id: r for r in tokens.count_tokens(docs_of(spark, texts), _model_path()).collect()}
    for i, t in enumerate(texts):
        assert got[i].n_tokens == len(lib.encode(t)) and got[i].n_bytes == len(t.encode()) and got[i].over_limit == (got[i].n_tokens > 4096)


def test_counts_of_awkward_rows(spark):
    got = tokens.count_tokens(awkward(spark), _model_path()).collect()
    assert len(got) == 10 and [r.n_tokens for r in got if r.doc_id in (0, 1)] == [0, 0] and [r.over_limit for r in got if r.doc_id == 3] == [True]
    assert tokens.count_tokens(awkward(spark).limit(0), _model_path()).count() == 0


# ------------------------------------------------------------------ 9 toxicity


def toxic_rows(n=400):
    rng = random.Random(8)
    words = ["".join(rng.choice(["ba", "ko", "mi", "tu", "ren", "sol"]) for _ in range(rng.randint(1, 3))) for _ in range(200)]
    bad = ["stupid", "idiot", "moron"]
    out = []
    for i in range(n):
        t = [rng.choice(words) for _ in range(40)]
        if i % 5 == 0:
            for _ in range(2):
                t.insert(rng.randrange(40), rng.choice(bad))
        out.append((" ".join(t), int(i % 5 == 0)))
    return out, words


def test_restored_words_are_scored():
    rows, words = toxic_rows()
    lex = toxicity.fit([t for t, _ in rows], [y for _, y in rows])
    plain = " ".join(words[:30])
    assert lex.score(plain) < 0.5 < lex.score(plain + " you idiot and moron")
    for disguised in ("1d10t", "idi0t", "$tup1d", "stuuuupid", "m0r0n", "i d i o t", "m.o.r.o.n", "i-d-i-o-t", "IDIOT", "St00pid m0ron"):
        assert lex.score(f"{plain} {disguised} {disguised}") >= 0.5, disguised
    assert lex.score(f"{plain} room 555 at 10 am, 3rd floor, 2nd b4 12.5 aaa") < 0.5
    assert 0 <= lex.score(None) <= 1 and lex.score("") == lex.score(None) < 0.5


def test_long_tokens_and_signs_at_their_start_are_decoded():
    rows, words = toxic_rows()
    lex = toxicity.fit([t for t, _ in rows], [y for _, y in rows])
    plain = " ".join(words[:30])
    for disguised in ("st" + "u" * 70 + "pid", "m" + "o" * 50 + "r" + "o" * 5000 + "n", "!d10t", "!diot"):
        assert lex.score(f"{plain} {disguised} {disguised}!") >= 0.5, disguised
    assert "idiot" in lex.restored("!d10t") and "idiot" in lex.restored("1d10t!!") and "idiot" in lex.restored("(1d10t)")
    assert lex.restored("bab4" * 40)
    assert lex.score(f"{plain} {'a' * 500} {'=' * 300} (room) 5! (see 3)") < 0.5


def test_decoding_equals_the_best_of_all_readings():
    rng = random.Random(3)
    words = Counter({w: rng.randint(1, 9) for w in "idiot stupid still tools list lost cool look ease seat gate test tell toll".split()})
    model = toxicity.CharModel.fit(words)
    keep = len(model.counts) - 2

    def cost(parts):
        total, state = 0.0, toxicity.BREAK * keep
        for letters, c in parts:
            total += c
            for x in letters:
                total += model.log_p(state, x)
                state = (state + x)[-keep:]
        return total + model.log_p(state, toxicity.BREAK)

    for _ in range(150):
        token = "".join(rng.choice("idiotsel10537@$!*-") * rng.choice((1, 1, 1, 2, 3)) for _ in range(rng.randint(1, 6)))
        readings = list(itertools.product(*toxicity.readings(token)))
        best = max(map(cost, readings))
        said = toxicity.decode(token, model)
        assert any("".join(x for x, _ in r) == said and abs(cost(r) - best) < 1e-9 for r in readings)


def test_scores_equal_a_plain_reading_of_the_lexicon():
    texts = ["you idiot person", "an idiot again", "idiot", "nice day", "good words here", "plain text"] * 3
    lex = toxicity.fit(texts, [1, 1, 1, 0, 0, 0] * 3)
    for text in [*texts, "", None, "1d10t!", "i d i o t", "IDIIIIOT and nothing", "x" * 5000]:
        low = (text or "").lower()
        words = set(re.findall(r"[^\W\d_]+", low)) | set(lex.restored(low))
        found = sorted((e for w in words if (e := max([lex.weight.get("=" + w, 0.0), *(lex.weight.get("^" + w[:k], 0.0) for k in range(3, min(7, len(w) - 1) + 1))])) > 0), reverse=True)
        x = [1.0, found[0] if found else 0.0, sum(found[1:3]), math.log(1 + sum(e > 2 for e in found)), math.log(1 + len(words))]
        z = max(-30.0, min(30.0, sum(a * b for a, b in zip(x, lex.link))))
        assert lex.score(text) == pytest.approx(1 / (1 + math.exp(-z)))
    assert lex.score("1d10t") > 0.5 > lex.score("good day")


def test_words_of_texts_and_their_evidence_equal_a_plain_search():
    rng = random.Random(3)
    letters = "abcdeßéñжω日本😀𐐨"
    some = ["".join(rng.choices(letters[:10], k=rng.randint(1, 9))) for _ in range(400)]
    weight = {f: 0.5 + i for i, f in enumerate(dict.fromkeys(["=" + w for w in some[:60]] + ["^" + w[: rng.randint(3, 7)] for w in some[60:120] if len(w) > 7]))}
    lex = toxicity.Lexicon(weight, (0.0, 0.01, 0.01, 0.1, -0.1))
    texts = [None, "", " \t\n", "1", *(rng.choice(" .1_\n").join(rng.choices(some, k=rng.randint(1, 30))) for _ in range(300)), *("".join(rng.choices(letters + " 1_\x1c\x85.", k=40)) for _ in range(300))]
    want = [set(re.findall(r"[^\W\d_]+", (t or "").lower())) for t in texts]
    words = lex.words_of(texts)
    assert list(map(sorted, words.spelled())) == list(map(sorted, want))
    evidence = [[e for w in ws if (e := max(weight.get("=" + w, 0.0), *(weight.get("^" + w[:k], 0.0) for k in range(3, 8) if k < len(w)), 0.0))] for ws in want]
    assert lex.evidence(words) == [toxicity.summary(e, len(ws)) for e, ws in zip(evidence, want)]
    assert list(map(sorted, toxicity._words_in([toxicity._packed(w, ["x"], ["y1"]) for w in want]).spelled())) == list(map(sorted, want))


def test_words_without_evidence_are_not_searched_one_by_one(monkeypatch):
    # They share three characters with a start that has evidence.
    asked, of_word = [], toxicity.Lexicon.of_word
    monkeypatch.setattr(toxicity.Lexicon, "of_word", lambda self, w: asked.append(w) or of_word(self, w))
    lex = toxicity.Lexicon({"=idiot": 3.0, "^idioti": 2.0}, (-1.0, 1.0, 0.0, 0.0, 0.0))
    texts = [" ".join("idi" + a + b + c for b in "abcdefgh" for c in "abcdefgh") + (" idiot" if a < "i" else "") for a in "abcdefghijklmnop"]
    assert [s > 0.5 for s in lex.scores(texts)] == [a < "i" for a in "abcdefghijklmnop"]
    assert "idiot" in asked and len(asked) < 100  # of 1,025 words


def test_features_handed_on_early_add_up(monkeypatch):
    monkeypatch.setattr(toxicity, "GATHERED", 5)
    rng = random.Random(4)
    some = ["".join(rng.choices("abé", k=rng.randint(1, 9))) for _ in range(60)]
    rows = [(rng.randint(0, 1), rng.randrange(toxicity.FOLDS), list(dict.fromkeys(rng.choices(some, k=rng.randint(0, 12))))) for _ in range(200)]
    own = sorted({g for w in some[:30] for g in toxicity.grams(w)})
    fake = SimpleNamespace(mapInArrow=lambda run, _: run, sparkSession=SimpleNamespace(sparkContext=SimpleNamespace(broadcast=lambda x: SimpleNamespace(value=x))))
    run = toxicity._features_counted(fake, pa.table({"item": own}))
    batches = [pa.RecordBatch.from_arrays([pa.array([y], pa.int32()), pa.array([k], pa.int32()), pa.array([toxicity._packed(w)], pa.binary())], names=["toxic", "fold", "row"]) for y, k, w in rows]
    got, handed = Counter(), list(run(iter(batches)))
    for item, y, k, n in (r.values() for b in handed for r in b.to_pylist()):
        got[item, y, k] += n
    assert len(handed) > 2 and got == Counter((g, y, k) for y, k, w in rows for g in {g for x in w for g in toxicity.grams(x)} & set(own))


def test_training_does_not_depend_on_partitions(spark):
    rows = [(i, t, "en", "s", 0) for i in range(40) for t in (f"an idiot number {i}" if i % 2 else f"a nice day {i}", f"second text of {i}")]
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id long, toxic int")
    fits = [toxicity.train(spark.createDataFrame(rows, DOCS).repartition(k), labels) for k in (1, 5)]
    assert fits[0].weight == fits[1].weight and fits[0].link == fits[1].link


def test_toxicity_learns_from_every_labelled_row_and_its_whole_text(spark):
    # More rows of a label than the sample once held, and toxic words that only long texts have.
    rows = [(i, ("an idiot " if i % 50 == 0 else "a nice day ") + ("plain words " * 500 + "scoundrel" if i % 1000 == 0 else f"number {i}"), "en", "s", 0) for i in range(12_000)]
    labels = spark.createDataFrame([(i, int(i % 50 == 0)) for i in range(12_000)], "doc_id long, toxic int")
    docs = spark.createDataFrame(rows, DOCS)
    known = toxicity._labelled(labels)
    learned = [i for i in range(12_000) if zlib.crc32(str(i).encode()) % 5]
    read = toxicity._train_rows(docs, known, len(learned))
    assert {(r.toxic): r["count"] for r in read.groupBy("toxic").count().collect()} == Counter(int(i % 50 == 0) for i in learned)
    lex = toxicity.train(docs, labels)
    assert lex.weight["=scoundrel"] > 0 and lex.weight["=idiot"] > lex.weight["=scoundrel"]


def test_distributed_fit_counts_like_the_local_one(spark):
    rows, _ = toxic_rows()
    at = [i for i in range(600) if zlib.crc32(str(i).encode()) % 5][: len(rows)]
    rows = [(i, t + " 1d10t" * (y and i % 2), y) for i, (t, y) in zip(at, rows)]
    docs = spark.createDataFrame([(i, t, "en", "s", 0) for i, t, _ in rows], DOCS)
    lex = toxicity.train(docs, spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int"))
    want = toxicity.fit([t for _, t, _ in rows], [y for _, _, y in rows])
    assert lex.weight == pytest.approx(want.weight) and lex.prior == want.prior and lex.chars.counts == want.chars.counts
    assert lex.link == pytest.approx(want.link, abs=0.5)  # other folds


def test_character_model_counts_every_word_and_text(spark):
    # More distinct words than the model's list once held, and a second text of each doc_id.
    rows = [(i, f"{'an idiot' if i % 2 else 'a nice day'} " + " ".join(f"{chr(97 + j % 26)}{chr(97 + j // 26 % 26)}{chr(97 + j // 676 % 26)}{chr(97 + i % 26)}{chr(97 + i // 26)}" for j in range(100))) for i in range(400)]
    rows += [(i, f"zzz{chr(97 + i % 26)} and more") for i in range(400)] + rows[:50]
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)], "doc_id long, toxic int")
    lex = toxicity.train(spark.createDataFrame([(i, t, "en", "s", 0) for i, t in rows], DOCS).repartition(3), labels)
    seen = Counter(w for i, t in set(rows) if zlib.crc32(str(i).encode()) % 5 for w in set(t.split()))
    assert len(seen) > 25_000
    want = [Counter() for _ in range(toxicity.ORDER + 1)]
    for w, n in seen.items():
        s = toxicity.BREAK * 3 + w + toxicity.BREAK
        for i in range(3, len(s)):
            for k in range(5):
                want[k][s[i - k + 1 : i + 1]] += n.bit_length()
    assert lex.chars.counts == [dict(c) for c in want] and lex.chars.symbols == len({c for w in seen for c in w}) + 1


def test_toxicity_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = toxicity.toxicity(docs, labels).join(labels, "doc_id").filter("held_out").collect()
    assert sum(r.predicted == r.toxic for r in got) / len(got) > 0.9
    assert docs.count() == toxicity.toxicity(docs, labels).count()


def test_toxicity_of_awkward_rows(spark):
    labels = spark.createDataFrame([(4, 1), (4, 0), (5, None), (None, 1), (3, 0), (77, 1)], "doc_id long, toxic int").withColumn("text", F.lit("x"))
    got = toxicity.toxicity(awkward(spark), labels).collect()
    assert len(got) == 10 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    assert toxicity.toxicity(awkward(spark), labels.limit(0)).count() == 10 and toxicity.toxicity(awkward(spark).limit(0), labels).count() == 0


# ------------------------------------------------------------------ 10 language model


def test_base_scores_and_a_proper_model(spark):
    rng = random.Random(6)
    words = ["alpha", "Beta", "gamma,", "δ", "x"]
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 30))) for _ in range(80)] + [None, "", "never seen words", "ALPHA\talpha\x0bx"]
    df = docs_of(spark, texts).withColumn("score", F.lit(1))
    for head in (suffix_tree.HEAD, 2):
        got = {r.doc_id: r for r in suffix_tree.score_texts(df, K.crc_mod("doc_id", 7) == 2, head).collect()}
        from collections import Counter
        from zlib import crc32

        c = Counter()
        toks = {i: [w for w in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if w] + [None] for i, t in enumerate(texts)}
        for i in toks:
            if crc32(str(i).encode()) % 7 != 2:
                c.update(toks[i])
        n, v = sum(c.values()), len(c)
        for i, ts in toks.items():
            r = got[i]
            assert (r.n_tokens, r.n_known, r.train_tokens) == (len(ts), sum(c[x] > 0 for x in ts), n)
            assert r.base_score == pytest.approx(sum(math.log10((c[x] + 1) / (n + v + 1)) for x in ts), abs=1e-9)
            assert r.held_out == (crc32(str(i).encode()) % 7 == 2) and r.score < 0
    held = [r for r in got.values() if r.held_out]
    assert sum(r.score for r in held) > 2 * sum(r.base_score for r in held)


def test_tree_states_are_the_longest_suffixes():
    import pyarrow as pa

    rows = lambda d: tuple(np.array(x, np.int64) for x in zip(*[(c, s, n) for c, m in d.items() for s, n in m.items()]))
    a, b = ord("a"), ord("b")
    kept = [rows({0: {a: 5, b: 3, 255: 2}}), rows({a: {a: 1, b: 4}}), rows({(b << 8) | a: {a: 7}})]
    t = suffix_tree.SuffixTree.build(kept, pull=1.0)
    root = {s: (n + 0.5) / (10 + 128.5) for s, n in {a: 5, b: 3, 255: 2}.items()}
    after_a = {s: ({a: 1, b: 4}.get(s, 0) + root[s]) / 6 for s in root}
    after_ba = {s: ({a: 7}.get(s, 0) + after_a[s]) / 8 for s in root}
    want = math.log10(root[b] * root[a] * after_ba[a] * after_a[b] * root[255])
    assert t.score(pa.array(["BAab", None, ""])).tolist() == pytest.approx([want, math.log10(root[255]), math.log10(root[255])], abs=1e-6)
    long = "ba" * 1000
    step = root[b] * root[a]
    assert t.score(pa.array([long]))[0] == pytest.approx(math.log10(step) + 999 * (math.log10(after_ba[b]) + math.log10(root[a])) + math.log10(after_ba[255]), abs=1e-2)
    total = 10 ** t.log_p[:, :-1].astype(float).copy()
    assert np.allclose(total.sum(1) + 10 ** t.log_p[:, -1].astype(float) * (257 - 3), 1, atol=1e-5)


def test_scores_of_awkward_rows(spark):
    got = suffix_tree.lm_scores(awkward(spark)).collect()
    assert len(got) == 10 and all(math.isfinite(r.score) and math.isfinite(r.base_score) for r in got) and [r.n_tokens for r in got if r.doc_id in (0, 1, 2)] == [1, 1, 1]
    assert suffix_tree.lm_scores(awkward(spark).limit(0)).count() == 0
    nothing = suffix_tree.score_texts(awkward(spark), F.lit(True)).collect()
    assert all(r.train_tokens == 0 and r.n_known == 0 and r.base_score == 0 for r in nothing)


# ------------------------------------------------------------------ pipeline


def test_pipeline_equals_its_stages_by_brute_force(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    full = spark.read.parquet(f"{sf}/documents.parquet")
    model = langid.train(full)
    rows = [r for r, p in zip(docs, model.predict([r.text for r in docs])[0]) if p != "und"]
    lex = toxicity.train(spark.createDataFrame(rows, full.schema), spark.read.parquet(f"{sf}/labels.parquet"))
    rows = [r for r in rows if lex.score(r.text) < 0.5]
    fps = {r.doc_id: slow_fingerprint(r.text) for r in rows}
    comp = {i: i for i in fps}
    for _ in range(5):
        for i in fps:
            for j in fps:
                if (fps[i] ^ fps[j]).bit_count() <= 2:
                    comp[i] = comp[j] = min(comp[i], comp[j])
    rows = [r for r in rows if comp[r.doc_id] == r.doc_id]
    items = [decontaminate.normalise(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    rows = [r for r in rows if not any(x in decontaminate.normalise(r.text) for x in items)]
    got = corpus_pipeline.run(spark, sf).collect()
    assert sorted(r.doc_id for r in got) == sorted(r.doc_id for r in rows) and all(r.round_trip for r in got)
    assert 0 < len(got) < len(docs) and len(corpus_pipeline.STAGES) == 5


def slow_scores(train, texts, depth=suffix_tree.DEPTH):
    """log10 probabilities by the definition: every context counted, tested and smoothed by itself."""
    from collections import Counter, defaultdict

    framed = lambda t: [-1, *(t or "").encode().lower(), -1]
    nexts = defaultdict(Counter)
    for t in map(framed, train):
        for i in range(1, len(t)):
            for k in range(min(depth, i) + 1):
                nexts[tuple(t[i - k : i])][t[i]] += 1
    tot = {c: sum(x.values()) for c, x in nexts.items()}

    def kept(c):
        up = c[1:]
        gain = sum(n * math.log(n / tot[c] / (nexts[up][s] / tot[up])) for s, n in nexts[c].items())
        return tot[c] >= suffix_tree.MIN_COUNT and gain >= suffix_tree.GAIN * (len(nexts[c]) + 1)

    stays = {c for c in nexts if c and kept(c)}

    def p(c, s):
        if not c:
            return (nexts[()][s] + 0.5) / (tot.get((), 0) + 0.5 * 257)
        return (nexts[c][s] + suffix_tree.PULL * p(c[1:], s)) / (tot[c] + suffix_tree.PULL) if c in stays else p(c[1:], s)

    return [sum(math.log10(p(tuple(t[max(0, i - depth) : i]), t[i])) for i in range(1, len(t))) for t in map(framed, texts)], stays


def test_rare_contexts_of_a_large_corpus_stay_in_the_tree(spark, monkeypatch):
    rng = random.Random(11)
    texts = [None, "", "Ab é", "zqxj" * 3] + ["".join(rng.choice("abcd ") for _ in range(rng.randint(1, 2000))) + (" xqz" if i % 50 == 1 else f" q{rng.choice('abcd')}" if i % 5 == 1 else "") for i in range(400)]
    train = [t for i, t in enumerate(texts) if i % 4]
    want, stays = slow_scores(train, texts)
    # Seen a few times among 300,000 bytes, and yet far from chance.
    assert tuple(b"xq") in stays and sum(len(t or "") for t in train) > 250_000
    monkeypatch.setattr(suffix_tree, "BLOCK", 40_000)
    df = docs_of(spark, texts).repartition(3)
    got = {r.doc_id: r.score for r in suffix_tree.score_texts(df, F.col("doc_id") % 4 == 0).collect()}
    assert [got[i] for i in range(len(texts))] == pytest.approx(want, rel=1e-5)
