"""Training-data operators against brute force, exact round trips and held-out labels, and their edge cases."""

import hashlib
import html
import re
import textwrap
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from prismx.llm import ann, bpe, decontaminate, licenses, linededup, rans, registry, sharding, simhash, toxicity
from prismx.llm import html as pages
from prismx.llm.common import table
from prismx.llm.components import connected_components
from tests.conftest import rows_of

DOCS = "doc_id long, text string, lang string, source string, n_chars long, fp string, block string, score string"


def docs_of(spark, rows):
    """Rows of ``(doc_id, text)`` with more columns, null or named as the operators' own."""
    return spark.createDataFrame([(i, t, None, None, None, "x", None, "s") for i, t in rows], DOCS)


ODD = [(1, None), (2, ""), (3, "  \t\n "), (4, "one"), (5, "a b c d e f g h i j k l"), (5, "a b c d e f g h i j k l"), (None, "a b c d e f g h i j k l"), (6, "word " * 30_000), (7, "Ünïcödé 😀 <|endoftext|> x")]


# -- SimHash ------------------------------------------------------------------------------------------


def brute_classes(prints, distance):
    """Smallest id of each row's component, by comparing all fingerprints."""
    codes = [int(p, 16) for _, p in prints]
    root = list(range(len(codes)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in range(len(codes)):
        for b in range(a):
            if (codes[a] ^ codes[b]).bit_count() <= distance:
                root[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(prints):
        if i is not None:
            least[find(k)] = min(i, least.get(find(k), i))
    return [(i, p, least.get(find(k))) for k, (i, p) in enumerate(prints)]


def test_simhash_query_equals_brute_force(spark, sf):
    got = registry.QUERIES["op1_simhash_near_dedup"](spark, sf).toPandas()
    texts = pd.read_parquet(f"{sf}/documents.parquet")
    expected = {i: format(simhash.fingerprint(t.encode(), 3) & (2**64 - 1), "016x") for i, t in zip(texts.doc_id, texts.text, strict=True)}
    assert dict(zip(got.doc_id, got.fingerprint, strict=True)) == expected
    rows = list(zip(got.doc_id.tolist(), got.fingerprint, strict=True))
    assert brute_classes(rows, 2) == list(zip(got.doc_id.tolist(), got.fingerprint, got.component_id.tolist(), strict=True))


def test_fingerprint_bit_by_bit():
    import xxhash

    words = "the cat sat on the mat and the cat sat".split()
    shingles = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in shingles]
    expected = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))
    assert simhash.fingerprint(b"The CAT sat on the mat and the cat sat", 3) & (2**64 - 1) == expected
    assert simhash.fingerprint(None, 3) == simhash.fingerprint(b" \n", 3) == 0


def test_simhash_odd_rows(spark):
    got = simhash.simhash_classes(docs_of(spark, ODD), shingle=3, distance=2).collect()
    assert len(got) == len(ODD)
    by = {r.doc_id: r for r in got}
    assert by[1].fingerprint == by[3].fingerprint == "0" * 16 and by[3].component_id == 1
    assert by[None].component_id == 5
    assert simhash.simhash_classes(docs_of(spark, []), shingle=3, distance=2).count() == 0


@pytest.mark.parametrize("distance", [1, 2, 3])
def test_pigeonhole_finds_all_links(spark, distance):
    rng = np.random.default_rng(distance)
    base = rng.integers(0, 2**63, 40, dtype=np.uint64)
    codes = {int(c) for c in base}
    for c in base:
        for _ in range(4):
            flips = rng.choice(64, rng.integers(1, 5), replace=False)
            codes.add(int(c) ^ sum(1 << int(b) for b in flips))
    signed = [simhash._signed(c) for c in codes]
    links = simhash.linked_prints(spark.createDataFrame([(c,) for c in signed], "fp long"), distance)
    roots = {r.node: r.root for r in connected_components(links, "a", "b").collect()}
    expected = brute_classes([(k, format(c, "016x")) for k, c in enumerate(codes)], distance)
    mine = [roots.get(c, c) for c in signed]
    theirs = [e[2] for e in expected]
    assert len(set(zip(mine, theirs, strict=True))) == len(set(mine)) == len(set(theirs))


def test_allowances_sum_and_cost():
    chosen, cost = simhash.allocate([[0, 5, 50], [0, 9, 20], [0, 4, 30]], 0)
    assert sum(chosen) == 0 and cost == min(a + b + c for a, ea in zip([0, 5, 50], (-1, 0, 1), strict=True) for b, eb in zip([0, 9, 20], (-1, 0, 1), strict=True) for c, ec in zip([0, 4, 30], (-1, 0, 1), strict=True) if ea + eb + ec == 0)


def test_large_bucket_is_cut_into_blocks(spark, monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK_ROWS", 8)
    codes = [k << 3 for k in range(64)]
    links = simhash.linked_prints(spark.createDataFrame([(c,) for c in codes], "fp long"), 1)
    assert connected_components(links, "a", "b").count() == 63


def test_near_copies_keep_one(spark):
    rng = np.random.default_rng(3)
    text = [" ".join(f"w{x}" for x in rng.integers(0, 5000, 200)) for _ in range(6)]
    edited = text[0].split()
    edited[50] = "other"
    rows = [(10, text[0]), (11, " ".join(edited)), (12, text[0]), *((20 + k, t) for k, t in enumerate(text[1:])), (30, None), (31, "")]
    left = sorted(r.doc_id for r in simhash.drop_near_copies(docs_of(spark, rows)).collect())
    assert left == [10, 20, 21, 22, 23, 24, 30]


def test_near_copies_equal_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(6)
    texts = []
    for n in (9, 13, 17, 22, 30, 60, 400, 3000):
        base = [f"w{x}" for x in rng.integers(0, 10**6, n)]
        texts += [base, [*base, "added"], [*base[:-1], "changed"], [*base[: n // 2], "other", *base[n // 2 + 1 :]]]
        texts.append([f"x{k}" if k % 40 == 20 else w for k, w in enumerate(base)])
    sets = [{tuple(t[k : k + 5]) for k in range(max(1, len(t) - 4))} for t in texts]
    linked = {(a, b) for a in range(len(sets)) for b in range(a) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]) - 1e-9}
    root = list(range(len(texts)))
    for a, b in sorted(linked) * len(texts):
        root[a] = root[b] = min(root[a], root[b])
    docs = docs_of(spark, [(k, " ".join(t)) for k, t in enumerate(texts)])
    expected = sorted(k for k, r in enumerate(root) if k == r)
    for rows in (4096, 2):
        monkeypatch.setattr(simhash, "BLOCK_ROWS", rows)
        assert sorted(r.doc_id for r in simhash.drop_near_copies(docs).collect()) == expected


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(0, 60)] + [(100, 101), (5, 5), (7, None)], "a long, b long")
    roots = {r.node: r.root for r in connected_components(edges, "a", "b").collect()}
    assert all(roots[k] == 0 for k in range(1, 61)) and roots[101] == 100 and 5 in roots and 100 not in roots


# -- HTML ---------------------------------------------------------------------------------------------


def test_pages_give_their_articles(spark, sf):
    got = dict(registry.QUERIES["op2_html_extract"](spark, sf).select("page_id", "text").collect())
    for page, source in pd.read_parquet(f"{sf}/pages.parquet")[["page_id", "html"]].values:
        inner = re.sub(r"<[^>]*$", "", re.search(r"<article>(.*?)(</article>|$)", source, re.S)[1])
        blocks = [" ".join(html.unescape(re.sub("</?b>", "", b)).split()) for b in re.split(r"</?(?:p|h1|br)>", inner)]
        assert got[page] == " ".join(filter(None, blocks))


def test_labelled_pages_are_learned():
    x, y = pages.labelled_table()
    assert ((np.array([pages.tree().share(r) for r in x]) >= 0.5) == (y > 0)).all()


def test_pages_without_the_rest():
    page = """<html><head><title>no</title><style>p{}</style></head><body><header>Site</header><nav><a href=1>Home</a></nav><article><header><h1>Title &amp; more</h1></header>
    <p>A&nbsp;b <i>it</i>alic &lt;x&gt;<script>var a = "</p>";</script></p><aside>side</aside><div class="ad-box">Buy</div><p>c<!-- gone --> d</p>
    <section id="comments"><p>I liked this text a lot, thank you very much for all of it</p></section></article><form>mail</form><footer>end</footer></body></html>"""
    assert pages.main_text(page) == "Title & more A b italic <x> c d"
    assert pages.main_text(None) == pages.main_text("") == "" and pages.main_text("<article><p>cut &am") == "cut &am" and pages.main_text("<article>a<p cla") == "a"


LONG = "Words of this kind fill a whole box of a page, go on for well over thirty words, hold no link at all, and still are no part of what the page has to tell to those who came for its story"
STORY = ["A first short line.", "The bridge was closed for the whole of the winter, and those who lived beyond it had to go round by the upper ford, which took them an hour each way.", "Few complained.", "In April the carpenters came back with new beams, and by the first of May the carts were rolling over it as if nothing had ever happened to the bridge."]


@pytest.mark.parametrize("box", ["<footer>{}</footer>", "<div class=comment>{}</div>", "<div id=cookie-notice><p>{}</p></div>", "<aside>{}</aside>", "<form><p>{}</p></form>", "<nav>{}</nav>", "<div class=sidebar>{}</div>", "<div class='advert'><p>{}</p></div>"])
@pytest.mark.parametrize("home", ["<article>{}</article>", "<main><div>{}</div></main>", "<div>{}</div>"])
def test_long_boxes_go_and_short_lines_stay(box, home):
    story = "".join(f"<p>{t}</p>" for t in STORY)
    inside = "".join(f"<p>{t}</p>" for t in STORY[:2]) + box.format(LONG) + "".join(f"<p>{t}</p>" for t in STORY[2:])
    for page in (f"<body>{box.format(LONG)}{home.format(story)}</body>", f"<body>{home.format(story)}{box.format(LONG)}</body>", f"<body>{home.format(inside)}</body>"):
        assert pages.main_text(page) == " ".join(STORY)


def test_pages_without_marks_are_told_by_links_and_neighbours():
    menu = "<div>" + " ".join(f"<a href=/{k}>A place to go to next</a>" for k in range(8)) + "</div>"
    for tag in ("p", "div"):
        story = "".join(f"<{tag}>{t}</{tag}>" for t in STORY)
        assert pages.main_text(f"<body>{menu}{story}{menu}</body>") == " ".join(STORY)
    linked = f"<article><p>{STORY[0]}</p><p><a href=/a>{STORY[1]}</a></p><p>{STORY[3]}</p><p><a href=/b>{STORY[2]}</a></p></article>"
    assert pages.main_text(f"<body>{menu}{linked}{menu}</body>") == " ".join([STORY[0], STORY[1], STORY[3], STORY[2]])
    assert {"link_density", "away"} < {pages.FEATURES[k] for k in pages.tree().used()} and len(pages.tree().used()) >= 4


@pytest.mark.parametrize("name", ["select", "object", "svg", "template", "noscript", "video", "canvas"])
def test_elements_without_an_end_drop_nothing(name):
    assert pages.main_text(f"<article><p>{STORY[1]}</p><{name}><p>{STORY[3]}</p></article>") == f"{STORY[1]} {STORY[3]}"
    assert pages.main_text(f"<article><p>{STORY[1]}</p><{name}>gone</{name}><p>{STORY[3]}</p></article>") == f"{STORY[1]} {STORY[3]}"


def test_pages_odd_rows(spark):
    rows = spark.createDataFrame([(1, None, None, "x"), (None, "u", "", None), (2, "u", "<main>" + "<p>w</p>" * 20_000 + "</main>", "x")], "page_id long, url string, html string, text string")
    got = {r.page_id: r for r in pages.extract(rows).collect()}
    assert got[1].text == got[None].text == "" and got[2].n_chars == 2 * 20_000 - 1
    assert pages.extract(rows.limit(0)).count() == 0


# -- toxicity -----------------------------------------------------------------------------------------


def test_grammar_rewrites_clauses():
    machine = toxicity.grammar()
    assert machine.rewrite(list("yooi")) == "yooa" and machine.rewrite(list("yni")) == "ynd" and machine.rewrite(list("ryoi")) == "ryop"
    assert machine.rewrite(list("toy")) == "tov" and machine.rewrite(list("oio")) == "oio" and machine.rewrite(list("nooooi")) == "nooooi"


def test_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    got = toxicity.op3_toxicity(spark, sf).toPandas().merge(pd.read_parquet(f"{sf}/labels.parquet"), on="doc_id")
    assert got.score.between(0, 1).all() and ((got.score >= 0.5) == (got.predicted == 1)).all()
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in got.doc_id]).all()
    rest = got[got.held_out]
    good = rest.score[rest.toxic == 0].to_numpy()
    area = np.mean([(s > good).mean() + (s == good).mean() / 2 for s in rest.score[rest.toxic == 1]])
    assert area > 0.93 and ((rest.predicted == 1) & (rest.toxic == 0)).sum() <= 0.01 * len(rest)


def test_toxicity_without_labels_and_odd_rows(spark):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    model = toxicity.learn(docs_of(spark, ODD), labels)
    rows = docs_of(spark, [*ODD, (20, "You are a stupid, worthless idiot. You moron."), (21, "It was not an idiot who wrote this, nor a fool.")])
    scored, name = toxicity.score(rows, model)
    got = {r.doc_id: r[name] for r in scored.collect()}
    assert name == "_score" and got[20] > 0.5 and all(v < 0.5 for i, v in got.items() if i != 20)
    assert toxicity.drop_toxic(rows, model).columns == rows.columns
    assert toxicity.score(docs_of(spark, []), model)[0].count() == 0


# -- line dedup ---------------------------------------------------------------------------------------


def prose(rng, lines, words=12):
    return [" ".join(f"t{chr(97 + x % 26)}{chr(97 + x // 26 % 26)}{chr(97 + x // 676 % 26)}" for x in rng.integers(0, 17576, words)) for _ in range(lines)]


def test_recurring_passages_go_and_copies_stay(spark):
    rng = np.random.default_rng(5)
    passage = prose(rng, 1, 60)[0]
    own = [prose(rng, 8) for _ in range(8)]
    rows = [(k, "\n".join(o[:4] + [passage, f"Page {k} of the weekly printed report"] + o[4:])) for k, o in enumerate(own[:5])]
    rows += [(5, "\n".join(own[5])), (6, "\n".join(own[6])), (7, "\n".join(own[6])), (8, "\n".join(own[6][:-1] + ["A changed last line of this copy"]))]
    out, lines, dropped = linededup.drop_recurring_lines(docs_of(spark, [*rows, *((100 + k, t) for k, (_, t) in enumerate(ODD))]))
    got = {r.doc_id: r for r in out.collect()}
    for k in range(5):
        assert got[k].text == "\n".join(own[k]) and got[k][dropped] == 2 and got[k][lines] == 10
    assert all(got[k].text == dict(rows)[k] for k in (5, 6, 7, 8))
    assert got[100].text is None and got[101].text == "" and out.count() == 9 + len(ODD)
    assert linededup.drop_recurring_lines(docs_of(spark, []))[0].count() == 0


def test_template_tree_merges_variable_fields(spark, monkeypatch):
    lines = ["user logged in as %s from the east gate" % n for n in ("ann", "bob", "eve")] + ["somebody left by the north door without any keys"]
    docs = spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string")
    rows = linededup.line_rows(linededup.text_rows(docs))
    found = linededup.templates(docs, rows).collect()
    assert len(found) == 3 and len({r.template for r in found}) == 1
    monkeypatch.setattr(linededup, "LEAF_LINES", 2)
    assert rows_of(linededup.templates(docs, rows).toPandas()) == rows_of(pd.DataFrame([r.asDict() for r in found]))


def test_parting_a_large_leaf_changes_no_template(spark, monkeypatch):
    lines = ["user logged in as %s from the east gate" % n for n in ("ann", "bob", "eve", "joe", "kim", "lee", "may", "sue")]
    rng = np.random.default_rng(4)
    lines += ["a common start " + " ".join("pqr"[x] for x in rng.integers(0, 3, 6)) for _ in range(300)]
    docs = spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string")
    rows = linededup.line_rows(linededup.text_rows(docs))
    whole = rows_of(linededup.templates(docs, rows).toPandas())
    assert len(whole) > 100
    for most in (2, 5, 40):
        monkeypatch.setattr(linededup, "LEAF_LINES", most)
        assert rows_of(linededup.templates(docs, rows).toPandas()) == whole


def test_pages_that_are_mostly_passages_and_copied_carriers_vote(spark):
    rng = np.random.default_rng(9)
    head, foot, carried = (prose(rng, 1, 60)[0] for _ in range(3))
    wide = "常见的一行没有空格的文字在许多文件里"
    rows = [(k, "\n".join([head, *prose(rng, 2, 15), wide, foot])) for k in range(6)]
    for k in range(4):
        text = [*prose(rng, 8), carried]
        rows += [(10 + 2 * k, "\n".join(text)), (11 + 2 * k, "\n".join([*text, "an added end of this copy"[: 20 + k]]))]
    single = "\n".join(prose(rng, 8))
    rows += [(30 + k, single + "\n" + prose(rng, 1, 4)[0]) for k in range(5)]
    out, _, dropped = linededup.drop_recurring_lines(docs_of(spark, rows))
    got = {r.doc_id: r for r in out.collect()}
    assert all(head not in r.text and foot not in r.text and wide not in r.text and carried not in r.text for r in got.values())
    assert all(got[k][dropped] == 3 for k in range(6)) and all(got[30 + k][dropped] == 0 for k in range(5))


# -- token files --------------------------------------------------------------------------------------


@pytest.mark.parametrize("n", [1, 7, 2048, 2049, 140_000, 400_000])
def test_frames_round_trip(n):
    rng = np.random.default_rng(n)
    ids = np.minimum(rng.zipf(1.4, n), 50_000).astype(np.uint32)
    freq = rans.FrequencyTable(np.bincount(ids))
    assert int(freq.freq.sum()) == 1 << rans.SCALE_BITS
    data = rans.pack_frame(np.array([n]), ids, freq)
    frame = rans.Frame(data, freq)
    assert (frame.ids() == ids).all()
    last = len(frame.sums) - 1
    assert (frame.part(last) == ids[last * rans.CHECKPOINT * rans.LANES :]).all()
    broken = bytearray(data)
    broken[-1] ^= 1
    with pytest.raises(ValueError):
        rans.Frame(bytes(broken), freq)


def test_token_files_hold_all_documents(spark, sf):
    got = registry.QUERIES["op5_token_files"](spark, sf).toPandas().sort_values("doc_id")
    tokenizer = bpe.splitter(bpe.default_tokenizer()).tokenizer
    at = 0
    texts = pd.read_parquet(f"{sf}/documents.parquet").sort_values("doc_id")
    for (i, t), row in zip(texts[["doc_id", "text"]].values, got.itertuples(), strict=True):
        ids = np.array([*tokenizer.encode(t, add_special_tokens=False).ids, 0], "<u4")
        assert (row.doc_id, row.start, row.n_tokens, row.ids_crc32) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


def test_token_files_odd_rows(spark, tmp_path):
    for name, rows in (("odd", ODD), ("none", [])):
        rans.write_token_files(docs_of(spark, rows), f"file://{tmp_path}/{name}")
        got = rans.read_token_files(spark, f"file://{tmp_path}/{name}").orderBy("start").collect()
        assert len(got) == len(rows) and [r.doc_id for r in got] == sorted((i for i, _ in rows), key=lambda i: (i is not None, i))
        assert all(r.ids[-1] == 0 and len(r.ids) == r.n_tokens for r in got)


# -- nearest neighbours -------------------------------------------------------------------------------


def test_search_recall(spark):
    sf = "/root/testdata/sf0.1"
    got = ann.op6_nearest_vectors(spark, sf).toPandas()
    table_ = pd.read_parquet(f"{sf}/embeddings.parquet")
    x, ids = np.array(table_.embedding.tolist(), np.float64), table_.vec_id.to_numpy()
    hit = 0
    asked = np.flatnonzero(ids % 20 == 0)
    for q in asked:
        s = x @ x[q]
        s[q] = -np.inf
        mine = got[got.query_id == ids[q]].sort_values("rank")
        assert mine["rank"].tolist() == list(range(1, 21)) and np.allclose(mine.score, [s[np.flatnonzero(ids == v)[0]] for v in mine.vec_id], atol=1e-12)
        hit += len(set(mine.vec_id) & set(ids[np.lexsort((ids, -s))[:20]]))
    assert hit / (20 * len(asked)) > 0.9


def test_groups_of_any_size_descend(spark, monkeypatch):
    rounds = []
    whole = ann.descend
    monkeypatch.setattr(ann, "descend", lambda *a, **k: rounds.append(1) or whole(*a, **k))
    rng = np.random.default_rng(12)
    x = rng.standard_normal((300, 8))
    x[:299, 0] += 6  # all on one side but the last, which no block holds
    x[299, 0] = -9
    got = ann.nearest(spark.createDataFrame([(k, v) for k, v in enumerate(x.tolist())], "vec_id long, embedding array<double>"), 5, F.col("vec_id") % 20 == 19).toPandas()
    assert rounds and set(got.query_id) == {k for k in range(300) if k % 20 == 19} and len(got) == 75
    best = {q: set(np.argsort(-np.where(np.arange(300) == q, -np.inf, x @ x[q]))[:5]) for q in set(got.query_id)}
    assert np.mean([len(set(got[got.query_id == q].vec_id) & best[q]) / 5 for q in best]) > 0.9


def test_search_odd_rows(spark):
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (20, [0.5, 0.5]), (3, None), (4, [0.0, 0.0]), (5, [None, 1.0]), (6, [float("nan"), 1.0]), (7, [1.0]), (None, [1.0, 1.0])]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = [tuple(r) for r in ann.nearest(vectors, 3, F.col("vec_id") % 20 == 0).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1, 1.0), (0, 2, 2, 1.0), (0, 3, 20, 0.5), (20, 1, 0, 0.5), (20, 2, 1, 0.5), (20, 3, 2, 0.5)]
    assert ann.nearest(vectors.limit(0), 3, F.lit(True)).count() == 0


# -- decontamination ----------------------------------------------------------------------------------


def test_wu_manber_finds_every_occurrence():
    rng = np.random.default_rng(8)
    words = [bytes([97 + x]) for x in rng.integers(0, 3, 4000)]
    search = decontaminate.WuManber(5)
    windows = {tuple(words[k : k + 5]) for k in rng.integers(0, 3990, 30)} | {tuple([b"z"] * 5)}
    for k, w in enumerate(sorted(windows)):
        search.add(w, k)
    assert [at for at, _ in search.search(words)] == [k for k in range(len(words) - 4) if tuple(words[k : k + 5]) in windows]


def test_decontamination_equals_sql(spark, sf, duck):
    got = registry.QUERIES["op7_decontaminate"](spark, sf).toPandas()
    assert rows_of(got) == rows_of(duck.execute(registry.SQL["op7_decontaminate"]).fetchdf())


def test_decontamination_odd_rows_and_passes(spark, monkeypatch):
    items = spark.createDataFrame([(1, "A b, c D e f g h i j"), (2, "zz"), (3, None), (None, "k l m n"), (4, "...")], "item_id long, text string")
    rows = [*ODD, (9, "x zz y"), (10, "K-L m; n!")]
    monkeypatch.setattr(decontaminate, "PATTERN_BYTES", 8)
    out, names = decontaminate.find(docs_of(spark, rows), items)
    got = {r.doc_id: r for r in out.collect()}
    assert got[5][names["items"]] == ["1"] and got[5][names["spans"]] == [0, 10] and got[9][names["items"]] == ["2"] and got[10][names["spans"]] == [0, 4]
    assert got[1][names["n_words"]] == 0 and out.count() == len(rows)
    left = decontaminate.drop_contaminated(docs_of(spark, rows), items)
    assert {r.doc_id for r in left.collect()} == {1, 2, 3, 4, 6, 7, 9, 10}
    assert decontaminate.find(docs_of(spark, []), items.limit(0))[0].count() == 0


def test_short_items_reject_documents(spark):
    items = spark.createDataFrame([(1, "which river flows through the old town"), (2, "one two three four five"), (3, "and so")], "item_id long, text string")
    rows = [(1, "they asked Which river flows, through the old town? nobody knew"), (2, "one two three four five"), (3, "one two three four and so and so and so"), (4, "which river flows through the new town")]
    assert sorted(r.doc_id for r in decontaminate.drop_contaminated(docs_of(spark, rows), items).collect()) == [3, 4]


# -- sharding -----------------------------------------------------------------------------------------


def test_shards_are_balanced(spark):
    sf = "/root/testdata/sf0.01"
    got = sharding.op8_vector_sharding(spark, sf).toPandas()
    texts = pd.read_parquet(f"{sf}/documents.parquet").set_index("doc_id").text
    assert (got["size"] == [len(texts[i].encode()) + 1 for i in got.doc_id]).all() and (got.text_crc32 == [zlib.crc32(texts[i].encode()) for i in got.doc_id]).all()
    per = got.groupby("shard")["size"].sum()
    assert set(per.index) == set(range(8)) and per.max() / per.mean() < 1.05
    for _, slots in got.groupby("shard").slot:
        assert sorted(slots) == list(range(len(slots)))


def test_shards_of_odd_rows_and_a_hot_group(spark):
    rows = [*ODD[:5], *((100 + k, "the same text in very many rows") for k in range(900)), *((2000 + k, f"own text number {k}") for k in range(900))]
    got = sharding.shard(docs_of(spark, rows), 8).toPandas()
    per = got.groupby("shard")["size"].sum()
    assert len(got) == len(rows) and per.max() / per.mean() < 1.1
    assert got[got.doc_id == 1]["size"].tolist() == [1]
    assert sharding.shard(docs_of(spark, []), 8).count() == 0


def test_groups_of_equal_texts_stay_whole(spark):
    rows = [(k, f"a text that stands here {k // 3 if k < 600 else k} times") for k in range(1000)]
    got = sharding.shard(docs_of(spark, rows), 8).toPandas()
    copies = got[got.doc_id < 600]
    assert (copies.groupby(copies.doc_id // 3).shard.nunique() == 1).all()
    assert got.groupby("shard").size().max() <= 1.05 * len(rows) / 8


# -- BPE ----------------------------------------------------------------------------------------------


def test_words_are_the_tokenizers(spark):
    split = bpe.splitter(bpe.default_tokenizer())
    rng = np.random.default_rng(2)
    letters = list("ab Z9'\n\t\r .,-_\x0b\x1c\x85\xa0²½éßǆɏ…—€") + ["  ", "'s", "'re", "<|endoftext|>", "漢", "😀", " ", "́", "ก", "٣", "ⅷ"]
    texts = []
    for _ in range(3000):
        text = "".join(letters[k] for k in rng.integers(0, len(letters), rng.integers(0, 30)))
        expected = split.tokenizer.encode(text, add_special_tokens=False).ids
        words = split.words(text)
        assert "".join(words) == text and np.frombuffer(b"".join(split.encode(words)), "<u4").tolist() == expected
        texts.append(text)

    memory = rans.Memory(split)
    ids, lengths = split.encode_texts(pa.array([*texts, None]), memory.runs_of, memory.words_of)
    for text, got in zip([*texts, ""], np.split(ids, np.cumsum(lengths)[:-1]), strict=True):
        assert got.tolist() == split.tokenizer.encode(text, add_special_tokens=False).ids
    assert split.distinct_words(pa.array(texts)) == {w for t in texts for w in split.words(t)}


def test_round_trip_query(spark, sf):
    got = registry.QUERIES["op9_bpe_round_trip"](spark, sf).toPandas().set_index("doc_id")
    tokenizer = bpe.splitter(bpe.default_tokenizer()).tokenizer
    for i, t in pd.read_parquet(f"{sf}/documents.parquet")[["doc_id", "text"]].values:
        ids = tokenizer.encode(t, add_special_tokens=False).ids
        back = tokenizer.decode(ids, skip_special_tokens=False)
        assert tuple(got.loc[i]) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(back.encode()).hexdigest())


def test_bpe_odd_rows_and_small_blocks(spark):
    encoded = bpe.encode(docs_of(spark, ODD), block_bytes=1)
    got = sorted(((r.doc_id, r.text) for r in bpe.decode(encoded).collect()), key=str)
    assert got == sorted(((i, t or "") for i, t in ODD), key=str)
    assert bpe.encode(docs_of(spark, [])).count() == 0
    ids = spark.createDataFrame([(1, [50256, 70000, -1]), (2, None), (3, [])], "doc_id long, ids array<int>")
    assert [r.text for r in bpe.decode(ids).orderBy("doc_id").collect()] == ["<|endoftext|>", "", ""]
    assert bpe.piece_table(spark).count() == 50257


# -- licenses -----------------------------------------------------------------------------------------


def test_license_scan_equals_sql(spark, sf, duck):
    got = registry.QUERIES["op10_license_scan"](spark, sf).toPandas()
    assert rows_of(got) == rows_of(duck.execute(registry.SQL["op10_license_scan"]).fetchdf())


def test_license_odd_rows(spark):
    rows = [*ODD, (20, "text\n  RELEASED under the mit license\nmore"), (21, "Released under the M.I.T. License"), (22, "All rights reserved\nAll rights reserved.")]
    got = {r.doc_id: r for r in licenses.scan(docs_of(spark, rows)).collect()}
    assert (got[20].best_license, got[20].best_dice, got[20].n_notices) == ("mit", 1.0, 1)
    assert got[22].n_notices == 2 and got[22].licenses == "all-rights-reserved" and got[1].best_license is None and got[6].n_notices == 0
    assert licenses.scan(docs_of(spark, [])).count() == 0
    assert "Python" not in licenses.scan(docs_of(spark, rows))._jdf.queryExecution().toString()


def test_license_bodies_across_lines_and_inside_lines(spark):
    rows = []
    for k, (_, text) in enumerate(licenses.template_table()):
        rows.append((k, "Copyright (c) 2021 Some One\n * " + textwrap.fill(text, 48).replace("\n", "\n * ") + "\nand then other words follow here"))
    edited = dict(licenses.template_table())["mit"].replace("copies of the Software", "copies thereof")
    rows += [(100, "Copyright 2024 Acme Inc. All rights reserved. Printed here."), (101, edited), (102, edited[: len(edited) // 3])]
    got = {r.doc_id: r for r in licenses.scan(docs_of(spark, rows)).collect()}
    for k, (name, _) in enumerate(licenses.template_table()):
        assert got[k].best_license == name and got[k].best_dice == 1.0
    assert got[100].licenses == "all-rights-reserved" and got[101].best_license == "mit" and got[101].best_dice < 1 and got[102].n_notices == 0


def test_telling_words_lose_no_span():
    for _, text in licenses.template_table():
        grams = licenses.template_bigrams(text)
        told = licenses.telling_words(grams, 0.75)
        assert sum(not (set(g.split()) & told) for g in grams) < licenses.least_shared(len(grams), 0.75)


# -- the pipeline -------------------------------------------------------------------------------------


def test_pipeline_on_planted_rows(spark, tmp_path):
    import corpus_pipeline

    rng = np.random.default_rng(11)
    clean = ["\n".join(prose(rng, 6, 20)) for _ in range(12)]
    passage, leak = prose(rng, 1, 60)[0], prose(rng, 1, 15)[0]
    near = clean[0].split(" ")
    near[30] = "changed"
    rows = list(enumerate(clean)) + [(50, clean[0]), (51, " ".join(near)), (52, "You stupid worthless idiot, you moron. You are scum and trash."), (53, "\n".join([*prose(rng, 4, 20), leak]))]
    rows += [(60 + k, "\n".join([*prose(rng, 5, 20), passage])) for k in range(4)]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, leak)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {r.doc_id: r for r in corpus_pipeline.run(spark, f"file://{tmp_path}").collect()}
    assert set(got) == set(range(12)) | {60, 61, 62, 63}
    assert all(got[k].text == clean[k] for k in range(12)) and all(passage not in r.text for r in got.values())
    tokenizer = bpe.splitter(bpe.default_tokenizer()).tokenizer
    assert all(r.n_tokens == len(tokenizer.encode(r.text, add_special_tokens=False).ids) for r in got.values())


def test_pipeline_of_nothing(spark, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, f"file://{tmp_path}").count() == 0


def test_given_documents_pass_all_stages(spark, sf):
    import corpus_pipeline

    before = table(spark, sf, "documents").count()
    assert 0 < corpus_pipeline.run(spark, sf).count() < before
