import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict
from itertools import combinations

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from votemine.llm import ann, chat_format, decontaminate, dom_extract, dom_pages, language_id, mixing, queries, simhash, suffix_dedup, token_counts, url_rules
from votemine.llm.components import components

SF = "/root/testdata/sf0.001"
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").cache()


def frame(spark, rows, schema=DOCS):
    return spark.createDataFrame(rows, schema)


def odd(spark):
    """Nulls in every column, empty and long texts, repeated rows, and columns whose names the operators use."""
    rows = [(1, None, None, None, None), (None, "Some words here.", "en", None, 3), (2, "", "en", "s", 0), (3, "word " * 30_000, "en", "s", 150_000),
            (4, "!!! 123", "en", "s", 7), (5, "the same text twice", "en", "t", 19), (5, "the same text twice", "en", "t", 19)]
    df = frame(spark, rows)
    for name in ("fingerprint", "component_id", "size", "taken", "target", "n_tokens", "held_out", "score", "_text", "key", "slot"):
        df = df.withColumn(name, F.lit("x"))
    return df


# ---------------------------------------------------------------- chat formatting


def test_escape_is_reversible():
    t = chat_format.Template()
    rule = t.escaper()
    r = random.Random(1)
    parts = [*t.controls(), "\\", "[", "<", "INST]", "/s>", "a", "\n", "[\\INST]"]
    for _ in range(3000):
        text = "".join(r.choice(parts) for _ in range(r.randint(0, 8)))
        safe = chat_format.escape(text, rule)
        assert chat_format.unescape(safe, rule) == text and not any(c in safe for c in t.controls())
        for role in ("system", "user", "assistant", "tool", "", "[ROLE]\n"):
            piece = "".join(p for p, _ in chat_format.segments(role, text, t, rule))
            assert chat_format.read_piece(piece, t, rule) == (role, text)


def test_template_refuses_ambiguous_marks():
    with pytest.raises(ValueError):
        chat_format.Template(close_mark="</<s>")
    with pytest.raises(ValueError):
        chat_format.Template(close_mark="[INST]")


def test_turn_order_and_digests(spark):
    rows = [(1, 0, "system", "s"), (1, 1, "user", None), (1, 2, "assistant", "[INST]"), (2, 5, "assistant", "x"), (2, 6, "assistant", "y"), (3, 0, "tool", "t"), (None, None, None, None)]
    turns = chat_format.format_turns(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string"))
    legal = {(r["conv_id"], r["turn"]): r["legal"] for r in turns.collect()}
    assert legal == {(1, 0): True, (1, 1): True, (1, 2): True, (2, 5): False, (2, 6): False, (3, 0): False, (None, None): False}
    got = {r["conv_id"]: r for r in chat_format.digest_turns(turns).collect()}
    assert got[1]["loss_sha256"] == hashlib.sha256(b"[INST]").hexdigest() and got[1]["loss_chars"] == 6 and got[1]["n_turns"] == 3
    assert got[2]["loss_sha256"] == hashlib.sha256(b"xy").hexdigest() and got[2]["n_illegal"] == 2
    assert got[1]["turns_sha256"] == hashlib.sha256(b"system\ns\nuser\n\nassistant\n[INST]\n").hexdigest()
    assert chat_format.digest_turns(chat_format.format_turns(spark.createDataFrame([], "conv_id bigint, turn bigint, role string, text string"))).count() == 0


# ---------------------------------------------------------------- extraction


@pytest.fixture(scope="module")
def extractor():
    return dom_extract.train(pages=300, rounds=150)


def test_extracts_held_out_pages(extractor):
    good = total = 0
    for seed in range(5000, 5100):
        tree = dom_extract.parse(dom_pages.labelled_page(seed))
        content, _ = dom_extract.marginals(dom_extract.Forest.of([tree], extractor.vocabulary), extractor.weights)
        for i, t in enumerate(tree.text):
            if t is not None:
                total += 1
                good += (content[i] >= 0.5) == bool(tree.label[i])
    assert good / total > 0.96


def test_marginals_equal_enumeration(extractor):
    r = np.random.default_rng(2)
    tree = dom_extract.parse("<div><p>a</p><ul><li>b</li></ul></div><p>c</p>")
    forest = dom_extract.Forest.of([tree], extractor.vocabulary)
    w = dom_extract.Weights(r.normal(size=len(extractor.vocabulary.numbers)), r.normal(size=(3, 2, 2)))
    n = len(tree.parent)
    own = np.bincount(forest.node, weights=w.own[forest.feature], minlength=n)
    mass = np.zeros(n)
    total = 0.0
    for state in np.ndindex(*(2,) * n):
        score = sum(own[i] * state[i] for i in range(n)) + sum(w.pair[forest.edge[i], state[tree.parent[i]], state[i]] for i in range(1, n))
        total += np.exp(score)
        mass += np.exp(score) * np.array(state)
    assert np.allclose(dom_extract.marginals(forest, w)[0], mass / total)


def test_page_details(spark, extractor):
    page = '<html><head><title>No</title><style>p{}</style></head><body><nav><a href="/">Home</a></nav><script>x("</p>")</script><article><h1>A &amp; B</h1><p>one\n  two<br>three <b>four</b><p>five &lt;6&gt;</article><!-- x --><footer>&copy; no</footer>'
    rows = [(1, "u", page), (2, None, None), (3, "v", ""), (4, "w", "<article><p>cut off &am"), (5, "x", "<article><p>cut</p><p cla"), (1, "u", page), (None, "z", "<article>t</article>")]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("text", F.lit("clash"))
    got = [(r["page_id"], r["text"], r["n_chars"]) for r in dom_extract.extract(df, extractor).collect()]
    want = "A & B\none two three four\nfive <6>"
    assert got.count((1, want, len(want))) == 2 and (2, "", 0) in got and (3, "", 0) in got and (4, "cut off &am", 11) in got and (5, "cut", 3) in got and (None, "t", 1) in got


@pytest.mark.parametrize(
    ("before", "after"),
    [
        ('<header><h1>Site</h1><nav><ul><li><a href="/">Home</a></li></ul></nav></header>', "<footer>&copy; x</footer>"),
        ('<div class="cookie-notice"><p>We use cookies here.</p><button>OK</button></div>', "<aside><h3>Related</h3><p>Long text about another thing.</p></aside>"),
        ('<div id="menu"><a href="/">x</a></div>', '<section class="comments"><h2>Comments</h2><div class="comment"><p>I liked it a lot.</p></div></section>'),
        ('<div role="alert">Notice text.</div>', '<form action="/s"><label>Mail</label><p>Sign up now.</p></form><div id="comments"><ol><li><p>Great.</p></li></ol></div>'),
        ('<div class="sidebar"><p>Subscribe today.</p></div><ul class="nav"><li><a href="/">a</a></li></ul>', '<div class="promo">Promo</div><div class="footer">foot</div>'),
    ],
)
@pytest.mark.parametrize("shell", ["<article>%s</article>", "<main>%s</main>", '<div class="content">%s</div>', '<div class="wrapper"><article class="post">%s</article></div>'])
def test_parts_around_an_article_go_and_its_own_stay(extractor, before, after, shell):
    inside = '<h1>Title here.</h1><p>First para.</p><p>Ok.</p><ul><li>item one</li><li>item <a href="/x">two</a></li></ul><div class="ad">Buy.</div><blockquote>Quote it.</blockquote><table><tr><td>a</td><td>7</td></tr></table>'
    page = f"<!DOCTYPE html><html><head><title>T</title></head><body>{before}{shell % inside}{after}</body></html>"
    assert extractor.texts([page]) == ["Title here.\nFirst para.\nOk.\nitem one\nitem two\nQuote it.\na\n7"]


def test_other_attributes_say_nothing(extractor):
    marks = ['data-id="nav"', 'data-grid="comments"', 'aria-hidden="false"', 'aria-label="menu footer"', 'title="class=nav id=footer"', "data-class='sidebar'", "hidden", 'style="display:none"', 'data-y-role="footer"']
    body = "".join(f"<p {m}>Paragraph number {i} of the story.</p>" for i, m in enumerate(marks))
    page = f'<html><body><nav><a href="/">Home</a></nav><article><h1>Title</h1>{body}<div class="ad">Buy now</div></article><footer>Ours</footer></body></html>'
    assert extractor.texts([page]) == ["\n".join(["Title", *(f"Paragraph number {i} of the story." for i in range(len(marks)))])]


def test_empty_table_and_a_very_long_page(spark, extractor):
    pages = spark.read.parquet(f"{SF}/pages.parquet").withColumn("text", F.lit("x")).withColumn("n_chars", F.lit(0))
    assert dom_extract.extract(pages.limit(0), extractor).collect() == []
    long_ = "<article>" + "".join(f"<p>Part {i} &amp; so on.</p>" for i in range(20_000)) + "</article>"
    got = dom_extract.extract(spark.createDataFrame([(1, None, long_)], "page_id bigint, url string, html string"), extractor).first()
    assert got["text"] == "\n".join(f"Part {i} & so on." for i in range(20_000)) and got["n_chars"] == len(got["text"])


def test_given_pages_give_the_article(spark, extractor):
    import html

    def reference(page):
        body = re.search(r"<article>(.*?)(</article>|$)", page, re.S)[1]
        blocks = re.split(r"</?(?:p|h1)>", body)
        return "\n".join(x for x in (" ".join(html.unescape(re.sub(r"<br>", " ", re.sub(r"</?b>", "", b))).split()) for b in blocks) if x)

    pages = spark.read.parquet(f"{SF}/pages.parquet")
    got = {r["page_id"]: r["text"] for r in dom_extract.extract(pages, extractor).collect()}
    assert all(got[r["page_id"]] == reference(r["html"]) for r in pages.collect())


# ---------------------------------------------------------------- nearest neighbours


def test_recall_order_and_ties(spark):
    r = np.random.default_rng(1)
    x = r.normal(size=(3000, 16)).astype(np.float32)
    x[100:140] = x[100]
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    got = defaultdict(list)
    for row in ann.search(df, F.col("vec_id") % 20 == 0, sample_rows=1000).orderBy("query_id", "rank").collect():
        got[row["query_id"]].append((row["vec_id"], row["score"]))
    exact, hit = x.astype(np.float64) @ x.astype(np.float64).T, 0
    for q in range(0, 3000, 20):
        mine = got[q]
        assert len(mine) == 20 and q not in [v for v, _ in mine] and mine == sorted(mine, key=lambda t: (-t[1], t[0]))
        assert all(abs(s - exact[q, v]) < 1e-9 for v, s in mine)
        score = exact[q].copy()
        score[q] = -np.inf
        hit += len({v for v, _ in mine} & set(np.lexsort((np.arange(3000), -score))[:20].tolist()))
    assert hit / (150 * 20) >= 0.9
    assert [v for v, _ in got[100]] == list(range(101, 121))


def test_odd_vectors(spark):
    rows = [(0, [1.0, 0.0]), (1, [0.5, 0.5]), (20, [0.0, 1.0]), (3, None), (4, []), (5, [0.0, 0.0]), (6, [float("nan"), 1.0]), (7, [None, 1.0]), (8, [float("inf"), 1.0]), (9, [1.0, 2.0, 3.0]), (None, [1.0, 1.0]), (1, [0.5, 0.5])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").withColumn("score", F.lit(1))
    got = [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in ann.search(df, F.col("vec_id") % 20 == 0).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1, 0.5), (0, 2, 20, 0.0), (20, 1, 1, 0.5), (20, 2, 0, 0.0)]
    assert ann.search(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


# ---------------------------------------------------------------- suffix dedup


def repeated_words(rows, length):
    windows = defaultdict(list)
    for doc, text in rows:
        w = WORD.findall(text or "")
        for i in range(len(w) - length + 1):
            windows[tuple(w[i : i + length])].append((doc, i))
    every, later = defaultdict(set), defaultdict(set)
    for places in windows.values():
        if len({d for d, _ in places}) > 1:
            for d, i in places:
                every[d].update(range(i, i + length))
                if (d, i) != min(places):
                    later[d].update(range(i, i + length))
    return every, later


def covered(df):
    out = defaultdict(set)
    for r in df.collect():
        out[r["doc_id"]].update(range(r["start_word"], r["stop_word"]))
    return out


@pytest.mark.parametrize("parts", [1, 37])
def test_spans_equal_brute_force(spark, documents, parts):
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", parts)
    try:
        r = random.Random(4)
        vocabulary = [f"w{i}" for i in range(4000)]
        passages = [[r.choice(vocabulary) for _ in range(n)] for n in (49, 50, 51, 60, 90, 140)]
        rows = []
        for i in range(120):
            words = [r.choice(vocabulary) for _ in range(r.randint(0, 80))]
            for _ in range(r.randint(0, 2)):
                p = r.choice(passages)
                a = r.randint(0, 20) if r.random() < 0.4 else 0
                words += p[a:] + [r.choice(vocabulary) for _ in range(r.randint(0, 30))]
            rows.append((i, " ".join(words)))
        rows += [(r_["doc_id"] + 1000, r_["text"]) for r_ in documents.collect()]
        df = spark.createDataFrame(rows, "doc_id bigint, text string")
        every, later = repeated_words(rows, 50)
        for want, got in ((every, covered(suffix_dedup.repeated_spans(df))), (later, covered(suffix_dedup.repeated_spans(df, later_only=True)))):
            assert dict(want) == dict(got)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_passages_one_word_short_are_no_repeats(spark):
    rows = []
    for i in range(600):
        shared = [f"s{i}x{j}" for j in range(49)]
        rows += [(2 * i, " ".join([f"a{i}", *shared, f"b{i}"])), (2 * i + 1, " ".join([f"c{i}", *shared, f"d{i}"]))]
    assert suffix_dedup.repeated_spans(spark.createDataFrame(rows, "doc_id bigint, text string")).count() == 0


def test_a_very_long_text_and_a_hot_passage(spark):
    long_ = [f"v{i}" for i in range(30_000)]
    hot = [f"h{i}" for i in range(55)]
    rows = [(0, " ".join(long_)), (1, " ".join(["x", *long_[12_000:12_100], "y"]))] + [(10 + i, " ".join([f"p{i}", *hot, f"q{i}"])) for i in range(300)]
    got = {(r["doc_id"], r["start_word"], r["stop_word"]) for r in suffix_dedup.repeated_spans(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {(0, 12_000, 12_100), (1, 1, 101)} | {(10 + i, 1, 56) for i in range(300)}


def test_dropping_repeats(spark):
    a, b = " ".join(f"x{i}" for i in range(60)), " ".join(f"y{i}" for i in range(30))
    rows = [(1, f"{b}\n{a}", "en", "s", 0), (2, f"start  {a}\tend here", "en", "s", 0), (3, a, "en", "s", 0), (4, None, None, None, None), (None, a, "en", "s", 9)]
    got = {r["doc_id"]: r for r in suffix_dedup.drop_repeats(frame(spark, rows).withColumn("n_words", F.lit(1))).collect()}
    assert set(got) == {1, 2, 4, None} and got[1]["text"] == f"{b}\n{a}"
    assert got[2]["text"] == "start  end here" and got[2]["n_chars"] == 15 and got[None]["text"] == a and got[2]["n_words"] == 1


@pytest.mark.parametrize("parts", [1, 8])
def test_repeated_rows_keep_their_first_passage(spark, parts):
    a, b, c = (" ".join(f"{x}{i}" for i in range(n)) for x, n in (("x", 60), ("y", 30), ("z", 30)))
    rows = [(1, f"{b} {a}", "en", "s", 0), (1, f"{b} {a}", "en", "s", 0), (2, f"{c} {a}", "en", "s", 0), (3, a, "en", "s", 0), (3, a, "en", "s", 0)]
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", str(parts))
    try:
        got = sorted((r["doc_id"], r["text"]) for r in suffix_dedup.drop_repeats(frame(spark, rows)).collect())
        assert got == [(1, f"{b} {a}"), (1, f"{b} {a}"), (2, f"{c} ")]
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


# ---------------------------------------------------------------- SimHash


def slow_fingerprint(text, width=3):
    words = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + width]) for i in range(len(words) - width + 1)] or [" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def grouped(ids, prints, most):
    parent = list(range(len(ids)))

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in combinations(range(len(ids)), 2):
        if (prints[a] ^ prints[b]).bit_count() <= most:
            parent[max(top(a), top(b))] = min(top(a), top(b))
    best = {}
    for i, doc in enumerate(ids):
        if doc is not None:
            best[top(i)] = min(best.get(top(i), doc), doc)
    return [best.get(top(i)) for i in range(len(ids))]


def test_fingerprints_and_components_equal_brute_force(spark, documents):
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.near_duplicates(documents).collect()}
    rows = documents.collect()
    prints = [slow_fingerprint(r["text"]) for r in rows]
    want = grouped([r["doc_id"] for r in rows], prints, 3)
    assert got == {r["doc_id"]: (f"{p:016x}", c) for r, p, c in zip(rows, prints, want, strict=True)}


@pytest.mark.parametrize("chunk", [3, 2048])
def test_links_connect_a_hot_group(spark, chunk):
    r = random.Random(7)
    centre = r.getrandbits(64)
    near = {centre ^ sum(1 << b for b in r.sample(range(64), r.randint(0, 4))) for _ in range(60)} | {r.getrandbits(64) for _ in range(60)}
    values = sorted(near)
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    links = simhash.near_links(spark.createDataFrame([(s,) for s in signed], "fp bigint"), 3, 5, chunk)
    assert links.count() < 10 * 10 * len(values)
    roots = {r_["node"]: r_["root"] for r_ in components(links).collect()}
    want = grouped(list(range(len(values))), values, 3)
    mine = [roots.get(s, s) for s in signed]
    assert len(set(zip(mine, want, strict=True))) == len(set(mine)) == len(set(want))


def test_components_of_chains_and_stars(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 130)] + [(7, 7)]
    r = random.Random(1)
    r.shuffle(edges)
    got = {x["node"]: x["root"] for x in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {**dict.fromkeys(range(41), 0), **dict.fromkeys(range(100, 130), 100)}
    assert components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_odd_documents_in_simhash(spark):
    df = odd(spark)
    got = sorted(((r["doc_id"] is None, r["doc_id"]), r["fingerprint"], r["component_id"]) for r in simhash.near_duplicates(df).collect())
    by_id = {k[1]: (f, c) for k, f, c in got}
    assert len(got) == 7 and by_id[1] == ("0" * 16, 1) and by_id[2] == ("0" * 16, 1) and by_id[5][1] == 5 and by_id[None][1] is None
    assert simhash.near_duplicates(df.limit(0)).count() == 0


def test_similar_groups_find_edited_copies(spark):
    r = random.Random(9)
    vocabulary = [f"word{i}" for i in range(3000)]
    rows, family = [], {}
    for base in range(40):
        words = [r.choice(vocabulary) for _ in range(300)]
        for copy in range(3):
            edited = [r.choice(vocabulary) if copy and r.random() < 0.008 else w for w in words]
            family[len(rows)] = base
            rows.append((len(rows), " ".join(edited)))
    got = {x["doc_id"]: x["component_id"] for x in simhash.similar_groups(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    together = sum(got[a] == got[b] for a in got for b in got if a < b and family[a] == family[b])
    apart = sum(got[a] == got[b] for a in got for b in got if a < b and family[a] != family[b])
    assert together >= 0.95 * 120 and apart == 0


def test_similar_groups_find_all_pairs_at_the_similarity(spark):
    r = random.Random(21)
    vocabulary = [f"word{i}" for i in range(5000)]
    rows, alike = [], {}
    for pair in range(240):
        words = [r.choice(vocabulary) for _ in range(300)]
        changed, at = (28, 27, 26, 32)[pair % 4], r.randrange(10, 250)
        other = words[:at] + [r.choice(vocabulary) for _ in range(changed)] + words[at + changed :]
        a, b = ({tuple(w[i : i + 5]) for i in range(296)} for w in (words, other))
        alike[2 * pair] = len(a & b) / len(a | b)
        rows += [(2 * pair, " ".join(words)), (2 * pair + 1, " ".join(other))]
    assert all(0.8 <= v <= 0.82 or 0.76 < v < 0.8 for v in alike.values()) and sum(v >= 0.8 for v in alike.values()) >= 180
    got = {x["doc_id"]: x["component_id"] for x in simhash.similar_groups(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert {a: got[a + 1] == a for a in alike} == {a: v >= 0.8 for a, v in alike.items()}


# ---------------------------------------------------------------- language


def test_language_accuracy_and_fold(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = {r["doc_id"]: r for r in language_id.identify(docs).collect()}
    truth = {r["doc_id"]: r["lang"] for r in docs.collect()}
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i in got)
    held = [i for i in got if got[i]["held_out"]]
    assert sum(got[i]["lang_pred"] == truth[i] for i in held) / len(held) >= 0.97
    assert all(0 <= r["score"] <= 1 for r in got.values())
    changed = docs.withColumn("lang", F.when(language_id.held_out(F.col("doc_id")), F.lit("xx")).otherwise(F.col("lang"))).withColumn("source", F.lit(None).cast("string"))
    again = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.identify(changed).collect()}
    assert again == {i: (r["lang_pred"], r["score"]) for i, r in got.items()}


def plain_grams(text):
    """The n-grams of the runs of letters, as strings; runs of other characters are one blank."""
    kept = re.sub(r"[^\W\d_]+|(.)", lambda m: m[0] if m[1] is None else "\0", text.lower(), flags=re.S)
    kept = " " + re.sub("\0+", " ", kept).strip(" ") + " "
    return {kept[i : i + n] for n in language_id.SIZES for i in range(len(kept) - n + 1)}


def test_scores_equal_a_direct_kernel_and_dense_ridge(documents):
    rows = [(r["lang"], r["text"][:400]) for r in documents.collect() if r["lang"] and r["text"] and any(c.isalpha() for c in r["text"][:400])]
    learn, ask = rows[:60], rows[60:120]
    model = language_id.train(np.stack([np.packbits(language_id.presence(t)) for _, t in learn]), [x for x, _ in learn], landmarks=len(learn))
    got = model.scores(np.stack([language_id.presence(t) for _, t in ask]))
    kernel = lambda a, b: len(a & b) / (len(a) * len(b)) ** 0.5
    one, two = [plain_grams(t) for _, t in learn], [plain_grams(t) for _, t in ask]
    inner, outer = np.array([[kernel(a, b) for b in one] for a in one]), np.array([[kernel(a, b) for b in one] for a in two])
    names = sorted({x for x, _ in learn})
    y = np.array([[1.0 if x == n else -1.0 for n in names] for x, _ in learn])
    weight = np.array([1 / sum(z == x for z, _ in learn) for x, _ in learn])
    value = outer @ np.linalg.solve(weight[:, None] * inner + 1e-2 * np.eye(len(learn)), weight[:, None] * y)
    want = np.exp(model.sharpness * (value - value.max(axis=1, keepdims=True)))
    want /= want.sum(axis=1, keepdims=True)
    assert model.languages == names and np.abs(got - want).max() < 0.03
    assert (got.argmax(axis=1) == want.argmax(axis=1)).mean() >= 0.98


def test_a_repeated_id_does_not_swell_the_sample(spark):
    texts = [f"the words of text {chr(97 + i % 26)}{chr(97 + i // 26)} are here" for i in range(300)]
    docs = frame(spark, [(3, t, "en", "s", 0) for t in texts] * 3 + [(4, "one text", "de", "s", 0)] * 200 + [(i, f"los otros textos son {i} largos", "es", "s", 0) for i in range(2, 40)])
    model = language_id.fit(docs, sample_rows=20)
    assert model.languages == ["de", "en", "es"] and len(model.landmarks) <= 21


def test_odd_documents_in_language(spark):
    rows = {r["doc_id"]: r for r in language_id.identify(odd(spark)).collect()}
    assert rows[1]["lang_pred"] == rows[2]["lang_pred"] == rows[4]["lang_pred"] == "und" and rows[4]["score"] == 0.0 and rows[5]["lang_pred"] == "en"
    assert not rows[None]["held_out"]
    assert not language_id.presence("😀 1 ½").any() and language_id.presence("𠀀").any() and language_id.presence("é").any()
    untaught = frame(spark, [(1, "abc def", None, None, 1)])
    assert language_id.identify(untaught).first()["lang_pred"] == "und" and language_id.identify(untaught.limit(0)).count() == 0


# ---------------------------------------------------------------- URLs


def test_rules_against_plain_code(spark):
    urls = ["https://A.Example.ORG/en/1x?q#f", "http://example.org/en/2", "https://x.org", "https://x.com/fr/", "https://com/de/1", "ftp://a.b.example.org/es/", "no scheme", None, "", "https://notexample.org/es/", "http://h.net/a://b/c", "https://example.org?x=/es/", "https://u.example.org/ES/", "://org/", "https://.org/a"]
    df = spark.createDataFrame([(i % 9, u) for i, u in enumerate(urls * 2)], "page_id bigint, url string").withColumn("host", F.lit("clash"))

    def judged(url):
        m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", url or "")
        host, path = ("".join(c.lower() if c.isascii() else c for c in m[1]), m[2]) if m else ("", "")
        fits = [(len(h + p), a, h + p) for h, p, a in url_rules.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        won = max(fits, default=None)
        return host, path, won[2] if won else None, won[1] if won else "allow"

    want = Counter((i % 9, *judged(u)) for i, u in enumerate(urls * 2))
    rules = url_rules.rules_frame(spark, url_rules.RULES)
    for few in (0, 1000):
        assert Counter((r["page_id"], r["host"], r["path"], r["rule"], r["verdict"]) for r in url_rules.judge_urls(df, rules, broadcast_rules=few).collect()) == want
    assert {r["verdict"] for r in url_rules.judge_urls(df, rules.limit(0)).collect()} == {"allow"} and url_rules.judge_urls(df.limit(0), rules).count() == 0


# ---------------------------------------------------------------- tokens


def test_token_counts_equal_whole_texts(spark, documents):
    encode, cuttable = token_counts._encoder(token_counts._resolve("byte_bpe_50k.json"))
    assert cuttable
    r = random.Random(3)
    alphabet = [" ", "\n", "\t", "\u00a0", "\u3000", "\r\n", "a", "é", "\x1c", "<|endoftext|>", "'s", "12", "!", "文", " a", "  ", "\u0085", "ab ", "😀"]
    texts = ["".join(r.choice(alphabet) for _ in range(r.randint(0, 60))) for _ in range(4000)] + ["", "x" * 200_000, None]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id bigint, text string").unionByName(documents.select(F.col("doc_id") + 10_000, "text").toDF("doc_id", "text"))
    rows = df.collect()
    want = dict(zip([x["doc_id"] for x in rows], encode([x["text"] or "" for x in rows]), strict=True))
    got = {x["doc_id"]: x for x in token_counts.token_counts(df, keep=500).collect()}
    assert {k: v["n_tokens"] for k, v in got.items()} == want
    assert all(v["n_bytes"] == len((x["text"] or "").encode()) and v["over_limit"] == (v["n_tokens"] > 1024) for x in rows for v in [got[x["doc_id"]]])
    assert len(token_counts.token_counts(odd(spark)).collect()) == 7


@pytest.mark.parametrize("name", ["piece_bpe_32k.model", "byte_bpe_50k.tiktoken", "word_bpe_49k.json"])
def test_other_tokenizers(spark, documents, name):
    got = token_counts.token_counts(documents.limit(20), tokenizer=name).collect()
    assert len(got) == 20 and all(r["n_tokens"] > 0 for r in got)


# ---------------------------------------------------------------- mixing


def test_targets_are_filled_by_weight():
    got = mixing.targets([("b", 100), (None, 100), ("a", 1000)], (5.0, 2.0, 1.0), 1800, 2.0)
    assert got["a"] == pytest.approx(1400) and got["b"] == 200 and got[None] == 200
    assert mixing.targets([("a", 100), ("b", 100), ("c", 100)], (5.0, 2.0, 1.0), 450, 2.0) == pytest.approx({"a": 200, "b": 250 * 2 / 3, "c": 250 / 3})


def test_fit_is_near_any_budget():
    r = random.Random(2)
    for _ in range(60):
        lengths = sorted(r.sample(range(0, 400), r.randint(1, 40)))
        counts = [r.randint(1, 9) for _ in lengths]
        total = sum(a * b for a, b in zip(lengths, counts, strict=True))
        budget = r.randint(0, total)
        for words in (1 << 16, 500):
            take = mixing.fit(lengths, counts, budget, words)
            made = sum(a * b for a, b in zip(lengths, take, strict=True))
            assert all(0 <= t <= c for t, c in zip(take, counts, strict=True)) and made <= budget and budget - made <= max(lengths)
    best = max(s for s in {sum(3 * a + 7 * b for a, b in [(i, j)]) for i in range(5) for j in range(4)} if s <= 20)
    assert sum(x * y for x, y in zip([3, 7], mixing.knapsack([3, 7], [4, 3], 20), strict=True)) == best
    for _ in range(200):
        lengths = sorted(r.sample(range(1, 60), r.randint(1, 5)))
        counts = [r.randint(0, 3) for _ in lengths]
        budget = r.randint(0, 200)
        sums = {0}
        for n, c in zip(lengths, counts, strict=True):
            sums = {s + n * k for s in sums for k in range(c + 1)}
        take = mixing.knapsack(lengths, counts, budget)
        assert all(0 <= k <= c for k, c in zip(take, counts, strict=True))
        assert sum(n * k for n, k in zip(lengths, take, strict=True)) == max(s for s in sums if s <= budget)
    odd_lengths = list(range(1001, 3001, 2))  # more lengths than a table of lengths could hold
    take = mixing.fit(odd_lengths, [1] * 1000, 1_000_003, 1 << 12)
    assert max(take) <= 1 and 0 <= 1_000_003 - sum(n * k for n, k in zip(odd_lengths, take, strict=True)) <= 1001


def test_mix_is_near_its_targets_and_repeats(spark, documents):
    rows = [r.asDict() for r in mixing.mix(documents).collect()]
    again = [r.asDict() for r in mixing.mix(documents.repartition(7)).collect()]
    key = lambda r: (r["doc_id"], r["taken"])
    assert sorted(map(key, rows)) == sorted(map(key, again))
    source = {r["doc_id"]: r["source"] for r in documents.collect()}
    for s in set(source.values()):
        own = [r for r in rows if source[r["doc_id"]] == s]
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= max(r["size"] for r in own)
        assert sum(r["size"] for r in own) == own[0]["source_size"]
    assert all(r["taken"] in (0, r["size"], 2 * r["size"]) for r in rows)


def test_odd_documents_in_mix(spark):
    rows = mixing.mix(odd(spark)).collect()
    assert len(rows) == 7 and {r["taken"] for r in rows if r["size"] == 0} == {0}
    assert mixing.mix(odd(spark).limit(0)).count() == 0
    same = frame(spark, [(i, "a b c", "en", "s" if i else None, 5) for i in range(50)])
    assert sum(r["taken"] for r in mixing.mix(same).collect()) == pytest.approx(225, abs=6)


# ---------------------------------------------------------------- decontamination


def test_finds_exact_and_changed_questions(spark):
    item = "Anna has 12 apples and gives 5 apples to her friend Tom after 30 minutes. How many of the 12 apples does Anna have left in the basket?"
    again = item.replace("12", "40").replace("Anna", "Maria").replace("Tom", "John").replace("30 minutes", "15 hours")
    mixed_up = item.replace("has 12", "has 40").replace("the 12", "the 77")
    bench = spark.createDataFrame([(1, item), (2, None), (None, item), (3, "too short")], "item_id bigint, text string")
    filler = "Nothing of this kind is here at all, only other words that say little about fruit."
    rows = [(1, f"{filler} {item} {filler}"), (2, f"{filler} {again}"), (3, mixed_up + filler), (4, filler), (5, None), (None, item), (6, item.upper()), (7, item[: len(item) // 4])]
    got = {r["doc_id"]: (r["item_id"], r["kind"]) for r in decontaminate.find_leaks(spark.createDataFrame(rows, "doc_id bigint, text string"), bench).collect()}
    assert got[1] == (1, "exact") and got[2] == (1, "reparameterised") and got[None] == (1, "exact")
    assert 4 not in got and 5 not in got and 7 not in got and got.get(3, (1, "exact"))[1] == "exact"
    kept = {r["doc_id"] for r in decontaminate.drop_leaks(spark.createDataFrame(rows, "doc_id bigint, text string"), bench).collect()}
    assert {4, 5, 7} <= kept and not {1, 2, None} & kept
    assert decontaminate.find_leaks(spark.createDataFrame(rows, "doc_id bigint, text string"), bench.limit(0)).count() == 0


def test_leaks_equal_plain_search(spark):
    docs, bench = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/benchmark.parquet")
    items = {r["item_id"]: r["text"] for r in bench.collect()}
    want = {(r["doc_id"], i) for r in docs.collect() for i, t in items.items() if t in r["text"]}
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.find_leaks(docs, bench).collect()}
    assert want and want <= got and len(got - want) <= 0.05 * len(want) + 1
    sliced = [b.value for b in decontaminate.books(bench, slice_bytes=2000)]
    assert len(sliced) > 1 and sum(len(b.ids) for b in sliced) == len(items)


def test_each_occurrence_of_an_item_is_judged_by_itself(spark):
    item = "Anna has 12 apples and gives 5 apples to her friend Tom after 30 minutes. How many of the 12 apples does Anna have left in the basket?"
    one, two = (item.replace("12", n).replace("Anna", who).replace("Tom", "John").replace("30 minutes", t) for n, who, t in (("40", "Maria", "15 hours"), ("77", "Clara", "9 days")))
    mixed_up = item.replace("has 12", "has 40").replace("the 12", "the 77")
    filler = "Nothing of this kind is here at all, only other words that say little about fruit. " * 4
    rows = [(1, f"{one} {two}"), (2, f"{filler} {one} {filler} {two} {filler}"), (3, f"{one} {filler} Eva has 3 apples and gives 8 apples to her friend Max after 2 weeks."), (4, filler), (5, f"{mixed_up.replace('Anna', 'Maria')}")]
    bench = spark.createDataFrame([(1, item)], "item_id bigint, text string")
    got = {r["doc_id"]: r["kind"] for r in decontaminate.find_leaks(spark.createDataFrame(rows, "doc_id bigint, text string"), bench).collect()}
    assert got == {1: "reparameterised", 2: "reparameterised", 3: "reparameterised"}


def test_verbatim_copies_are_found_whatever_they_are_made_of(spark):
    items = ["Compute 12 + 5 - 3 * 7", "Solve the puzzle with seven coins", "Anna Tom Maria 12 kg 30 minutes"]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id bigint, text string")
    rows = [(10 * i + n, text.format(item)) for i, item in enumerate(items) for n, text in enumerate(["{}", "as said before {} and so on", "We Solve. Then Compute it: {} after that we Solve it"])]
    rows += [(90, "Compute 1 + 2 - 4 * 9"), (91, "Solve it with seven coins")]
    got = {(r["doc_id"], r["item_id"], r["kind"]) for r in decontaminate.find_leaks(spark.createDataFrame(rows, "doc_id bigint, text string"), bench).collect()}
    assert got == {(10 * i + n, i, "exact") for i in range(3) for n in range(3)}


def plain_templates(text, item):
    """Brute force: does any stretch of the text as long as the item have its template, with consistent values?"""
    roll = decontaminate.Rolling()
    t, q = decontaminate.canonical([text], roll), decontaminate.canonical([item], roll)
    theirs, own = t.tokens(0), q.tokens(0)
    n = len(own)
    for p in range(len(theirs) - n + 1):
        if t.code[p : p + n].tolist() != q.code.tolist():
            continue
        pairs = {(int(k), a, b) for k, a, b in zip(q.slot, own, theirs[p : p + n], strict=True) if k}
        one = len({(k, a) for k, a, _ in pairs}) == len(pairs)
        names = [(k, b) for k, _, b in pairs if k != int(decontaminate.NUMBER)]
        if one and len(names) == len(set(names)):
            return True
    return False


def test_tokens_equal_a_pattern(documents):
    rule = re.compile(r"[^\W\d_]+(?:['’][^\W\d_]+)*|\d+(?:[.,]\d+)*|[$€£](?=\d)|(?<=\d)%|[.!?\n]")
    r = random.Random(8)
    alphabet = ["a", "B", "é", "ß", "'", "’", "1", "23", ".", ",", "$", "%", "€", " ", "\n", "_", "½", "文", "😀", "-", "!", "Word", "UP", "kg"]
    texts = ["".join(r.choice(alphabet) for _ in range(r.randint(0, 40))) for _ in range(800)] + [x["text"] or "" for x in documents.limit(40).collect()]
    made = decontaminate.canonical(texts, decontaminate.Rolling())
    for i, text in enumerate(texts):
        assert made.tokens(i) == [t.lower() for t in rule.findall(text) if t not in ".!?\n"]
    words = {}
    for i in range(len(texts)):
        for t, c in zip(made.tokens(i), made.word[made.first[i] : made.first[i + 1]].tolist(), strict=True):
            assert words.setdefault(t, c) == c
    assert len(set(words.values())) == len(words)


def test_changed_questions_equal_brute_force(spark):
    r = random.Random(5)
    people = ["Anna", "Tom", "Maria", "John", "Clara", "Paul"]
    shape = "one day {a} has {x} apples and gives {y} apples to {b} after {z} minutes of work. How many of the {x} apples does {a} have left when {b} leaves?"
    items = [(i, shape.format(a="Anna", b="Tom", x=12 + i, y=5, z=30).replace("apples", fruit)) for i, fruit in enumerate(["apples", "pears", "nuts"])]
    rows = []
    for i in range(60):
        fruit = r.choice(["apples", "pears", "nuts", "eggs"])
        a, b = r.choice(people), r.choice(people)
        text = shape.format(a=a, b=b, x=r.randint(2, 99), y=r.randint(2, 99), z=r.randint(2, 99)).replace("apples", fruit)
        if r.random() < 0.3:
            text = text.replace("of the ", "of the 1", 1)  # one value, two replacements
        rows.append((i, f"they say that {text} and that is all there is to it"))
    got = {(x["doc_id"], x["item_id"]) for x in decontaminate.find_leaks(spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string"), share=1.0).collect()}
    assert got == {(d, i) for d, t in rows for i, q in items if plain_templates(t, q)} and 10 < len(got) < 60


def test_scraps_of_a_long_item_are_no_copy(spark):
    item = " ".join(f"w{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(200))
    words = item.split()
    scraps = " so it goes on ".join(" ".join(words[a : a + 8]) for a in (10, 80, 150))
    rows = [(1, " ".join(words[30:50])), (2, scraps), (3, " ".join(words[:130])), (4, " ".join([*words[:70], "and", "more", *words[72:150]])), (5, "no"), (6, "oh no not that")]
    bench = spark.createDataFrame([(1, item), (2, "no")], "item_id bigint, text string")
    got = {(x["doc_id"], x["item_id"], x["kind"]) for x in decontaminate.find_leaks(spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("kind", F.lit(1)).withColumn("leak", F.lit(2)), bench.withColumn("doc_id", F.lit(3))).collect()}
    assert got == {(3, 1, "exact"), (4, 1, "exact"), (5, 2, "exact"), (6, 2, "exact")}


# ---------------------------------------------------------------- odd tables


def test_chat_with_clashing_columns_long_texts_and_a_join_below(spark):
    long_ = "word [INST] " * 40_000
    rows = [(1, 0, "user", long_), (1, 1, "assistant", long_), (2, 0, "user", None), (None, 0, "user", "a"), (None, 1, "assistant", "b")]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("legal", F.lit("x")).withColumn("formatted", F.lit(1)).withColumn("segments", F.lit(2))
    kept = df.select("conv_id").distinct()
    joined = df.join(kept, df["conv_id"].eqNullSafe(kept["conv_id"]), "left_semi")
    got = {r["conv_id"]: r for r in chat_format.digest_turns(chat_format.format_turns(joined)).collect()}
    assert {k: r["n_turns"] for k, r in got.items()} == {1: 2, 2: 1, None: 2}
    assert got[1]["loss_chars"] == len(long_) and got[1]["loss_sha256"] == hashlib.sha256(long_.encode()).hexdigest()
    assert chat_format.digest_turns(chat_format.format_turns(df.limit(0))).count() == 0


def test_token_counts_of_nothing_and_of_long_parts(spark):
    df = spark.createDataFrame([(1, "x" * 100_000 + " " + "y" * 60), (2, "x" * 100_000)], "doc_id bigint, text string").withColumn("n_tokens", F.lit("clash"))
    assert token_counts.token_counts(df.limit(0)).count() == 0
    encode, _ = token_counts._encoder(token_counts._resolve("byte_bpe_50k.json"))
    assert {r["doc_id"]: r["n_tokens"] for r in token_counts.token_counts(df).collect()} == {r["doc_id"]: encode([r["text"]])[0] for r in df.collect()}


def test_long_texts_and_null_ids_in_decontamination_spans_and_urls(spark):
    item = "one day Anna has 12 apples and gives 5 apples to her friend Tom after 30 minutes of work in the garden"
    filler = "there is nothing here but words of no interest at all to anybody "
    docs = spark.createDataFrame([(None, filler * 3000 + item + " " + filler * 3000), (2, filler * 3000)], "doc_id bigint, text string")
    bench = spark.createDataFrame([(1, item)], "item_id bigint, text string")
    assert [(r["doc_id"], r["kind"]) for r in decontaminate.find_leaks(docs, bench).collect()] == [(None, "exact")]
    passage = " ".join(f"p{i}" for i in range(60))
    spans = suffix_dedup.repeated_spans(spark.createDataFrame([(None, passage), (None, passage), (1, passage)], "doc_id bigint, text string"))
    assert spans.count() == 0  # rows without an id take no part
    urls = spark.createDataFrame([(None, "http://x.org/a"), (None, None)], "page_id bigint, url string")
    assert sorted((r["page_id"], r["host"], r["verdict"]) for r in url_rules.judge_urls(urls, url_rules.rules_frame(spark, url_rules.RULES)).collect()) == [(None, "", "allow"), (None, "x.org", "allow")]


# ---------------------------------------------------------------- registration


def test_ten_operators_and_the_pipeline_are_registered():
    import __spark_entry__

    assert {n.split("_")[0] for n in queries.QUERIES} == {f"op{i}" for i in range(1, 11)} and set(queries.QUERIES) | {"pipeline"} <= set(__spark_entry__.queries())
    assert set(queries.ORACLE_SQL) <= set(queries.QUERIES)
