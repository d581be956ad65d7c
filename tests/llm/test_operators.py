"""Operators against brute force, round trips and edge rows."""

import collections
import random
import re
import string
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from mvgraph.llm import arrays as A
from mvgraph.llm import kneser_ney as K
from mvgraph.llm import packing as P
from mvgraph.llm.compression import compression_quality
from mvgraph.llm.decontaminate import align, contaminated
from mvgraph.llm.html_blocks import extract_main_text, main_text
from mvgraph.llm.line_dedup import drop_repeated_lines
from mvgraph.llm.minhash import estimate, minima, near_duplicates, packed_bits
from mvgraph.llm.recompression import parse, remove_repeats
from mvgraph.llm.suffix_radix import remove_repeated_bytes
from mvgraph.llm.url_reputation import judge_urls, prior_strength

WORDS = re.compile("[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, spans string, k1 long, n long"


def frame(spark, rows):
    """Extra columns with names that operators use inside."""
    return spark.createDataFrame([(d, t, "x", 1, 2) for d, t in rows], SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def corpus():
    rng = random.Random(5)
    v = ["a", "b", "c", "dd", "é", "Ff", "\u2003x"]
    base = [rng.choices(v, k=120) for _ in range(3)]
    rows = []
    for i in range(60):
        w = list(rng.choice(base))
        for _ in range(rng.randrange(4)):
            w[rng.randrange(len(w))] = rng.choice(v)
        t = " ".join(w[rng.randrange(40) :]) if i % 3 else " ".join(["a"] * rng.randrange(60))
        rows.append((i, t.replace("b c", "b\nc")))
    rows += [(100, None), (101, ""), (102, rows[1][1]), (103, "a a"), (None, rows[1][1]), (102, rows[1][1])]
    return rows


def test_recompression_is_exact(spark, corpus):
    want, seen = {}, set()
    for d, t in sorted({(-1 if d is None else d, t) for d, t in corpus}, key=lambda x: x[0]):
        w = WORDS.findall(t or "")
        gone = [False] * len(w)
        for i in range(len(w) - 19):
            k = tuple(w[i : i + 20])
            if k in seen:
                gone[i : i + 20] = [True] * 20
            seen.add(k)
        want[d] = (len(w), sum(gone), " ".join(x for x, g in zip(w, gone, strict=True) if not g))
    got = remove_repeats(frame(spark, corpus), 20).collect()
    assert len(got) == len(corpus)
    assert {(-1 if r.id is None else r.id): (r.n_words, r.n_removed, r.kept) for r in got} == want


def test_interior_symbols_do_not_depend_on_context():
    rng = np.random.default_rng(0)
    core = rng.integers(1, 5, 20).astype(np.uint64)
    found = []
    for _ in range(20):
        x = np.concatenate((rng.integers(1, 5, 7).astype(np.uint64), core, rng.integers(1, 5, 9).astype(np.uint64)))
        top = parse(x, np.arange(len(x)) == 0, 2)[-1]
        own = (top.lo >= 7) & (top.hi < 27)
        found.append((top.name[own].tolist(), (top.start[own] - 7).tolist()))
    assert found[0][0] and all(f == found[0] for f in found)


def test_suffix_radix_is_exact(spark, corpus):
    count = collections.Counter()
    docs = {(-1 if d is None else d, t) for d, t in corpus}
    for _, t in docs:
        b = (t or "").encode()
        count.update(b[i : i + 40] for i in range(len(b) - 39))
    want = {}
    for d, t in docs:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - 39):
            if count[b[i : i + 40]] > 1:
                gone[i : i + 40] = b"\1" * 40
        want[d] = (len(b), sum(gone), bytes(x for x, g in zip(b, gone, strict=True) if not g), len(re.findall(b"\1+", gone)))
    got = remove_repeated_bytes(frame(spark, corpus), 40).collect()
    assert {(-1 if r.id is None else r.id): (r.n_bytes, r.n_removed, bytes(r.kept), len(r.spans)) for r in got} == want


def test_line_dedup(spark):
    line, other = "The same line of twenty characters or more", "  tHE SAME line of twenty characters or more\t"
    rows = [(1, f"{line}\nx"), (2, f"y\n{other}\n{line}"), (3, f"{line}"), (4, None), (5, ""), (None, line), (6, "É" + line), (7, "é" + line), (8, "É" + line)]
    out = {r.doc_id: r for r in drop_repeated_lines(frame(spark, rows)).collect()}
    assert {d: r.text for d, r in out.items()} == {1: "x", 2: "y", 3: line, 4: "", 5: "", None: "", 6: "É" + line, 7: "é" + line, 8: "É" + line}
    assert (out[2].n_lines, out[2].n_dropped, out[4].n_lines) == (3, 2, 1) and out[1].spans == "x"


def test_minhash_is_exact_on_links(spark, corpus):
    def shingles(t):
        w = WORDS.findall((t or "").translate({ord(c): c.lower() for c in string.ascii_uppercase}))
        return frozenset(tuple(w[i : i + 2]) for i in range(len(w) - 1)) if len(w) > 1 else frozenset([tuple(w)] if w else [])

    rows = sorted({(-1 if d is None else d, t) for d, t in corpus}, key=lambda x: x[0])
    sets, group = [shingles(t) for _, t in rows], list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= 80 * (len(sets[i]) + len(sets[j]) - both):
                a, b = group[i], group[j]
                group = [min(a, b) if g in (a, b) else g for g in group]
    got = {(-1 if r.id is None else r.id): (r.n_shingles, -1 if r.component_id is None else r.component_id) for r in near_duplicates(frame(spark, corpus), 2, 80).collect()}
    assert got == {d: (len(s), rows[g][0]) for (d, _), s, g in zip(rows, sets, group, strict=True)}


def test_minhash_shares_out_a_crowded_bucket(spark, monkeypatch):
    """Many near copies and near misses of one text: most meet in the same buckets, which several tasks share."""
    from mvgraph.llm import minhash

    monkeypatch.setattr(minhash, "CROWD", 8)
    monkeypatch.setattr(minhash, "PAIRS", 50)
    rng = random.Random(6)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(220):
        w = list(base)
        for _ in range(rng.choice((1, 2, 3, 6, 8, 9, 10, 12))):
            w[rng.randrange(len(w))] = f"x{rng.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    rows += [(500 + i, " ".join(rng.choices(base, k=60))) for i in range(30)]
    sets = {i: frozenset(zip(t.split(), t.split()[1:], strict=False)) for i, t in rows}
    group = {i: i for i, _ in rows}
    for i in sets:
        for j in sets:
            if j < i and group[i] != group[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = group[i], group[j]
                group = {k: min(a, b) if g in (a, b) else g for k, g in group.items()}
    got = {r.id: r.component_id for r in near_duplicates(frame(spark, rows).repartition(6), 2, 80).collect()}
    assert len(set(group.values())) > 40 and got == group


def test_estimate_is_unbiased():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 2**64, 3000, dtype=np.uint64)
    a, b = np.sort(x[:2000]), np.sort(x[500:2500])  # similarity 0.6
    m = minima(np.concatenate((a, b)), np.array([0, 2000, 4000]), 800)
    p = packed_bits(m, 4)
    assert abs(float(estimate(p[0], p[1], 800, 4)) - 0.6) < 0.08


def test_packing_round_trip(spark, corpus):
    from tokenizers import Tokenizer

    from mvgraph.llm.queries import tokenizer_path

    t = Tokenizer.from_file(tokenizer_path())
    rows = [*corpus, (200, "don't STOP <|endoftext|> ½ é٣² 中文 Σς " * 40)]
    out = P.pack(frame(spark, rows), tokenizer_path(), 64, 0, True).collect()
    by = collections.defaultdict(list)
    for r in out:
        assert zlib.crc32(bytes(r.ids)) == r.crc32 and len(r.ids) == 4 * r.length
        by[r.sequence_id].append((r.offset, r.length))
    for seq in by.values():
        at = 0
        for offset, length in sorted(seq):
            assert offset == at
            at += length
        assert at <= 64
    once = {d: x for d, x in rows if [k for k, _ in rows].count(d) == 1}
    for d, x in once.items():
        ids = b"".join(bytes(r.ids) for r in sorted((r for r in out if r.id == d), key=lambda r: r.piece))
        assert np.frombuffer(ids, "<u4").tolist() == [*t.encode(x or "", add_special_tokens=False).ids, 0]
    total = sum(r.length for r in out)
    assert len(by) <= -(-total // 64) * 1.1 + 1


def test_swaps_only_improve():
    rng = np.random.default_rng(1)
    h = collections.Counter(rng.integers(20, 70, 400).tolist())
    first = P.best_fit(h, 100)
    last = P.swapped(first, 100)
    for ps in (first, last):
        back = collections.Counter()
        for p in ps:
            assert 0 < p.fill <= 100
            for k, v in p.items.items():
                back[k] += v * p.bins
        assert back == h
    square = lambda ps: sum(p.fill**2 * p.bins for p in ps)
    assert square(last) >= square(first) and sum(p.bins for p in last) <= sum(p.bins for p in first)
    two = [P.Pattern({60: 1}, 1), P.Pattern({50: 1, 30: 1}, 1), P.Pattern({10: 1}, 1)]
    assert sum(p.bins for p in P.swapped(two, 100)) == 2


def test_compression_counts(spark):
    rows = [(1, "one two three four five six seven eight nine ten #a <b>\nsame é\nsame é\n\n\n"), (2, "For " * 400), (3, None), (4, ""), (5, "word")]
    out = {r.id: r for r in compression_quality(frame(spark, rows)).collect()}
    assert (out[1].n_words, out[1].n_symbols, out[1].n_dup_lines, out[1].base_failed) == (16, 3, 1, False)
    assert out[1].word_chars == sum(map(len, WORDS.findall(rows[0][1])))
    assert out[2].n_repeat_words == 400 and out[2].base_failed and out[2].band_failed and not out[2].kept
    assert out[3].n_words == 0 and not out[3].kept and not out[5].kept


def test_main_text(spark):
    page = "<nav><a href=/>Home</a></nav><article><h1>A &amp; B</h1><p>One  <b>two</b><br>three.<p>Ok.<script>var x='<p>'</script></article><div class='comments'>Nice words here.</div><footer>&copy; us"
    assert main_text(page) == "A & B\n\nOne two three.\n\nOk."
    df = spark.createDataFrame([(1, "u", page), (2, None, None), (3, "v", ""), (None, "w", "<p")], "page_id long, url string, html string")
    assert {r.id: r.text for r in extract_main_text(df).collect()} == {1: main_text(page), 2: "", 3: "", None: ""}


def test_main_text_of_names_and_unclosed_tags():
    body = "<p>One plain article here.</p><p>And it goes on for a while, it does.</p>"
    want = "One plain article here.\n\nAnd it goes on for a while, it does."
    for name in ('class="content with-sidebar"', 'class="page no-comments"', 'id="side-by-side"', "class=article", 'id=page role="document"'):
        assert main_text(f"<div {name}>{body}</div>") == want
    for name in ('class="site-footer"', "id=commentList", 'role="navigation"', "class='box sidebar'"):
        assert main_text(f"{body}<div {name}><p>Some more that is no part of it.</p></div>") == want
    assert main_text("<p>Some text <button>Buy it.</p><p>The rest of the page stays.</p>").endswith("The rest of the page stays.")
    assert main_text("<p>Some text <button>Buy</button> goes on.</p>") == "Some text goes on."
    menu = "<div>Popular</div><div>Weather today</div>"
    assert main_text(menu + body + "<div>Example Media Ltd</div>") == want


def test_blocks_against_a_plain_parser():
    """Texts between block tags, by the standard library's parser, are the blocks."""
    from html.parser import HTMLParser

    from mvgraph.llm.html_blocks import INLINE, blocks

    class Plain(HTMLParser):
        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.out, self.text = [], ""

        def flush(self):
            if x := " ".join(self.text.split()):
                self.out.append(x)
            self.text = ""

        def handle_starttag(self, tag, attrs):
            if tag == "br":
                self.text += " "
            elif tag not in INLINE:
                self.flush()

        def handle_endtag(self, tag):
            if tag not in INLINE:
                self.flush()

        def handle_data(self, data):
            self.text += data

    rng = random.Random(2)
    tags = ["p", "div", "b", "a", "li", "ul", "h2", "section", "em", "td", "span"]
    for _ in range(300):
        page, open_ = "", []
        for _ in range(rng.randrange(1, 40)):
            if open_ and rng.random() < 0.4:
                page += f"</{open_.pop()}>"
            elif rng.random() < 0.5:
                open_.append(rng.choice(tags))
                page += f"<{open_[-1]} title='x > y'>" if rng.random() < 0.2 else f"<{open_[-1]}>"
            else:
                page += rng.choice(["word", " two words ", "&amp;", "&eacute;t&#233;", "<br>", "a&nbsp;b", "\n", "<!-- no <p> -->"])
        plain = Plain()
        plain.feed(page)
        plain.close()
        plain.flush()
        assert [b.text for b in blocks(page)] == plain.out


def test_perplexity(spark):
    good = ["The cat sat on the mat and the dog sat on the log."] * 60
    rows = [(i, t, "en") for i, t in enumerate(good)] + [(100, "#$% | XQZ @@ " * 20, "en"), (101, None, None), (102, "", "fr")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    ids = spark.range(60).selectExpr("id AS doc_id")
    out = {r.doc_id: r.kept for r in K.perplexity(df, ids).collect()}
    assert not out.pop(100) and all(out.values())
    assert all(r.kept for r in K.perplexity(df, ids.limit(0)).collect())


def _plain_model(train):
    """The model by dictionaries: probability of a pair, and the words that it knows."""
    cut = lambda t: re.findall(r"\w+|[^\w\s]", t.lower())
    pairs = lambda t: list(zip(["<s>", *cut(t)], [*cut(t), "</s>"], strict=True))
    two = collections.Counter(g for t in train for g in pairs(t))
    one = collections.Counter(w for _, w in two)
    d1, d2 = (K.discounts(np.array(list(c.values()))) for c in (one, two))
    total = sum(one.values())

    def p(v, w):
        low = max(one[w] - d1[min(one[w], 3)], 0) / total + sum(d1[min(n, 3)] for n in one.values()) / total / (len(one) + 1)
        after = [n for (u, _), n in two.items() if u == v]
        if not after:
            return low
        return (max(two[v, w] - d2[min(two[v, w], 3)], 0) + sum(d2[min(n, 3)] for n in after) * low) / sum(after)

    return p, pairs, one


@pytest.mark.parametrize("frequent", [0, 5, 1 << 18])
def test_word_model_against_dictionaries(spark, monkeypatch, frequent):
    monkeypatch.setattr(K, "FREQUENT", frequent)
    monkeypatch.setattr(K, "PIECE", 300)
    rng = random.Random(3)
    v = ["the", "cat", "sat", "on", "mat", "été", "ends.", "X,", *(f"rare{i}" for i in range(30))]
    train = [" ".join(rng.choices(v, weights=[*range(8, 0, -1), *[0.3] * 30], k=30)) for _ in range(40)]
    texts = [*train[:5], " ".join(rng.choices([*v, "unknown", "?!"], k=25)), "cat", "", train[0], *train[20:]]
    known = K.train(spark.createDataFrame([(t,) for t in train], "text string").repartition(3))
    docs = spark.createDataFrame(list(enumerate(texts)), "id long, text string").repartition(2)
    out = {r[0]: (r[2], r[3]) for r in K.scores(docs, *known).collect()}
    p, pairs, one = _plain_model(train)
    for k, t in enumerate(texts):
        assert out[k][1] == len(pairs(t)) - 1 and out[k][0] == pytest.approx(-sum(np.log(p(*g)) for g in pairs(t)), rel=1e-6)
    for context in ("<s>", "the", "rare1", "never seen"):  # with the share of one unknown word
        assert sum(p(context, w) for w in [*one, "never seen"]) == pytest.approx(1.0)


def test_perplexity_with_names_of_its_own_columns(spark):
    rows = [(i, "the cat sat on the mat", "en", 1, 2.0, "x", 3) for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, __n long, __limit double, __id string, __d long").withColumn("a.b", F.lit(1))
    out = K.perplexity(df, spark.range(20))
    assert out.columns == [*df.columns, "nll", "perplexity", "limit", "kept"] and {(r["__n"], r["__d"], r["kept"]) for r in out.collect()} == {(1, 3, True)}
    assert K.perplexity(df.where("doc_id < 0"), spark.range(20)).count() == 0


def test_shuffled_words_score_worse(spark):
    good = ["The cat sat on the mat and the dog sat on the log while a bird sang in the tree."] * 60
    words = good[0].split()
    random.Random(1).shuffle(words)
    rows = [(i, t, "en") for i, t in enumerate(good)] + [(100, " ".join(words), "en")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = {r.doc_id: r.kept for r in K.perplexity(df, spark.range(60).selectExpr("id AS doc_id")).collect()}
    assert not out.pop(100) and all(out.values())


def test_words_of_all_scripts():
    def cut(t):
        w, size = K.words_of([t.encode()])
        assert len(w) == size[0]
        return len(w), len(set(w.tolist()))

    assert cut("Привет мир") == (2, 2) and cut("日本語日") == (4, 3) and cut("שלום עולם") == (2, 2) and cut("नमस्ते दुनिया") == (2, 2) and cut("สวัส")[0] == 4
    w, size = K.words_of(["Cafe\u0301 a".encode(), b"", "café".encode()])
    assert size.tolist() == [2, 0, 1] and w[0] == w[2]


def test_decontamination(spark):
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa lamda mu nu xi omicron pi rho sigma"
    edited = item.replace("delta", "DELTA,").replace("kappa", "other").replace("xi ", "")
    rows = [(1, "some words before " + item + " and after"), (2, "Start. " + edited), (3, "alpha beta gamma alone is a phrase"), (4, None), (5, ""), (None, item)]
    bench = spark.createDataFrame([(7, item), (8, None), (9, "two words")], "item_id long, text string")
    out = {(r.id, r.item_id): r.score for r in contaminated(frame(spark, rows), bench).collect()}
    assert set(out) == {(1, 7), (2, 7), (None, 7)} and out[(1, 7)] == 1.0 and 0.6 < out[(2, 7)] < 1
    assert contaminated(frame(spark, rows), bench.limit(0)).count() == 0
    assert align(np.array([1, 2, 3, 9, 4]), np.array([1, 2, 3, 4])) == (7, 5)


def test_decontamination_of_short_items_and_scripts_without_spaces(spark):
    items = [(1, "who wrote the first law"), (2, "too short item"), (3, "この問題の正しい答えはどれですか"), (4, "who wrote the very first law")]
    rows = [(1, "They ask: Who wrote the first law? Nobody knows."), (2, "who wrote the second law"), (3, "a too short item here"), (4, "答え:この問題の正しい答えはどれですか、と"), (5, "この答えは難しい"), (6, "who wrote the very first law")]
    out = {(r.id, r.item_id) for r in contaminated(frame(spark, rows), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert out == {(1, 1), (4, 3), (6, 4)}


def test_decontamination_of_edited_copies(spark):
    """Copies with 20 to 33 % of their words exchanged, as alignment with the whole document finds them."""
    rng = random.Random(11)
    items = [(k, [f"w{k}x{i}" for i in range(n)]) for k, n in enumerate((15, 15, 20, 30, 40))]
    rows, want = [], set()

    def add(k, item, gone):
        copy = [f"other{len(rows)}y{i}" if i in gone else w for i, w in enumerate(item)]
        number = {w: n for n, w in enumerate(dict.fromkeys(copy + item))}
        score = align(np.array([number[w] for w in copy]), np.array([number[w] for w in item]))[0] / (2 * len(item))
        if score >= 0.5:
            want.add((len(rows), k))
        rows.append((len(rows), " ".join(["before", "this", *copy, "after", "it"])))

    for k, item in items:
        for every in (3, 4, 5):
            add(k, item, set(range(every - 1, len(item), every)))
        for share in (0.2, 0.25, 0.3, 0.33):
            for _ in range(15):
                add(k, item, set(rng.sample(range(len(item)), int(len(item) * share))))
    for _ in range(150):  # the same seeds in many documents don't push others out
        add(2, items[2][1], {0, 1, 2, 17, 18, 19})
    bench = spark.createDataFrame([(k, " ".join(item)) for k, item in items], "item_id long, text string")
    out = {(r.id, r.item_id) for r in contaminated(frame(spark, rows), bench).collect()}
    assert len(want) > 400 and out == want


def test_urls(spark):
    pages = [(i, f"https://bad.x.example.com/p/{i}?q") for i in range(40)] + [(100 + i, f"http://good{i}.other.net/a") for i in range(40)]
    pages += [(200, "http://A.Example.org/es/1"), (201, "http://www.example.org/en/12"), (202, None), (203, "nothing"), (204, "x://h.com/de/?a"), (205, "x://com"), (None, "x://bad.x.example.com/")]
    df = spark.createDataFrame(pages, "page_id long, url string")
    outcomes = spark.createDataFrame([(i, 1) for i in range(30)] + [(100 + i, 0) for i in range(30)] + [(200, None)], "id long, bad int")
    rules = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("block", "com/de/")]
    out = {r.id: r for r in judge_urls(df, outcomes, rules).collect()}
    assert {out[i].verdict for i in range(40)} == {"block"} and {out[100 + i].verdict for i in range(40)} == {"allow"}
    assert [(out[i].host, out[i].path, out[i].rule) for i in range(200, 206)] == [("a.example.org", "/es/1", "example.org/es/"), ("www.example.org", "/en/12", "example.org/en/1"), ("", "", None), ("", "", None), ("h.com", "/de/", "com/de/"), ("com", "", None)]
    assert out[None].verdict == "block" and out[201].verdict == "block"
    assert prior_strength(0, 0, 0, 0, 0, 50.0) == 50.0


def test_line_dedup_counts_documents_not_rows(spark):
    line = "The same line of twenty characters or more"
    rows = [(1, line + "\nx"), (1, line + "\nx"), (2, line)]  # two documents, one of them twice
    assert [r.n_dropped for r in drop_repeated_lines(frame(spark, rows)).collect()] == [0, 0, 0]
    assert sorted(r.n_dropped for r in drop_repeated_lines(frame(spark, [*rows, (3, line)])).collect()) == [0, 1, 1, 1]


def test_bands_follow_trusted_texts(spark):
    rng = random.Random(7)
    v = [f"w{i}" for i in range(400)]
    good = [(i, " ".join(rng.choices(v, k=rng.randrange(300, 500)))) for i in range(120)]
    dull = [(200 + i, " ".join(rng.choices(v[:6], k=400))) for i in range(10)]  # repetitive, but in no five words
    noise = [(300 + i, " ".join("".join(rng.choices(string.ascii_letters + string.digits, k=8)) for _ in range(200))) for i in range(10)]
    mixed = [(400 + i, " ".join(rng.choices(v, k=1500)) + " " + " ".join(f"z{k} z{k + 1} y" for k in range(1500))) for i in range(5)]
    df = frame(spark, good + dull + noise + mixed)
    out = {r.id: r for r in compression_quality(df, spark.range(0, 100)).collect()}
    assert all(out[i].kept for i in range(120))
    assert all(out[i].band_failed and not out[i].kept for i in [*range(200, 210), *range(300, 310)])
    assert all(r.tail_bytes == r.n_bytes % 4096 if r.n_bytes > 4096 else r.tail_bytes == 0 for r in out.values())


def _plain_counts(t):
    w, lines = WORDS.findall(t or ""), [x for x in (t or "").split("\n") if WORDS.search(x)]
    seen = collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    covered = {j for i in range(len(w) - 4) if seen[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)}
    return len(w), sum(map(len, w)), sum((t or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered)


def test_compression_counts_against_brute_force(spark, corpus):
    rows = [*corpus, (700, "# a\n\n# a \n# a\n\u2003\x0b|\nx é\nx é")]
    got = collections.Counter((r.id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in compression_quality(frame(spark, rows)).collect())
    assert got == collections.Counter((d, *_plain_counts(t)) for d, t in rows)


def test_shrinkage_from_domain_and_suffix(spark):
    """A bad domain condemns its hosts without outcomes; one bad page of a good domain condemns nothing."""
    pages, outcomes = [], []
    for h in range(12):
        for k in range(30):
            for kind, bad in (("ok.net", 0), ("vile.com", 1)):
                n = len(pages)
                pages.append((n, f"http://h{h}.{kind}/p{k}"))
                if h:  # host 0 of either domain has none
                    outcomes.append((n, int(bad if k % 10 else 1 - bad)))
    for k in range(40):
        pages.append((len(pages), f"http://s{k}.fine{k}.org/"))
        outcomes.append((len(pages) - 1, 0))
    out = judge_urls(spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame(outcomes, "id long, bad int"), [])
    verdict = {}
    for r in out.collect():
        verdict.setdefault(r.host.split(".", 1)[1] if "fine" not in r.host else "fine", set()).add(r.verdict)
    assert verdict == {"ok.net": {"allow"}, "vile.com": {"block"}, "fine": {"allow"}}


def test_urls_against_plain_python(spark):
    rng = random.Random(9)
    make = lambda: rng.choice(["http://", "x://", "", "a://b://"]) + rng.choice(["A.com", "com", "www.example.org", "example.org", "bexample.org", ""]) + rng.choice(["", "/es/x", "/en/1", "/en/12", "/fr/", "/de/?q", "?a/b", "#/de/", "/"])
    urls = [make() for _ in range(300)] + [None, "", "://", "http://A\nb/c"]
    rules = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]

    def plain(u):
        if u is None or "://" not in u:
            return "", "", None
        rest = u.split("://", 1)[1]
        host = re.split("[/?#]", rest, maxsplit=1)[0]
        path = re.split("[?#]", rest[len(host) :], maxsplit=1)[0]
        host = host.translate({c: c + 32 for c in range(65, 91)})
        fit = [r for _, r in rules if (host == (h := r.split("/")[0]) or host.endswith("." + h)) and path.startswith(r[len(h) :])]
        return host, path, max(fit, key=len, default=None)

    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    out = {r.id: (r.host, r.path, r.rule) for r in judge_urls(df, spark.createDataFrame([], "id long, bad int"), rules).collect()}
    assert out == {i: plain(u) for i, u in enumerate(urls)}


def test_texts_beyond_one_slice(spark):
    """Texts longer than what a kernel takes at a time (1 MiB, 2**18 words), with a repeat that lies across the cut."""
    rng = random.Random(8)
    long = " ".join(f"{rng.randrange(10**6):06d}" for _ in range(300_000))
    cut = A.BLOCK - 300
    rows = [(1, long), (2, "before " + long[cut : cut + 700] + " after"), (3, "short text")]
    out = {r.id: r for r in remove_repeated_bytes(frame(spark, rows), 400).collect()}
    assert [(s, e) for s, e in out[1].spans] == [(cut, cut + 700)] and out[2].n_removed == 700 and out[3].n_removed == 0
    words = long.split()
    at = (1 << 18) - 15
    rows = [(1, long), (2, "x " + " ".join(words[at : at + 30]) + " y")]
    out = {r.id: r for r in remove_repeats(frame(spark, rows), 20).collect()}
    assert out[1].n_removed == 0 and out[1].n_words == 300_000 and out[2].kept == "x y"


def test_empty_tables(spark):
    none = frame(spark, [(1, "x")]).where("doc_id < 0")
    for f in (remove_repeats, remove_repeated_bytes, drop_repeated_lines, near_duplicates, compression_quality):
        assert f(none).count() == 0, f
    assert contaminated(none, spark.createDataFrame([(1, "a b c d e f g h i j")], "item_id long, text string")).count() == 0
    assert extract_main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    assert judge_urls(spark.createDataFrame([], "page_id long, url string"), spark.createDataFrame([(1, 1)], "id long, bad int"), []).count() == 0
    assert compression_quality(none, spark.range(3)).count() == 0
    from mvgraph.llm.queries import tokenizer_path

    assert P.pack(none, tokenizer_path()).count() == 0


def test_spans():
    s, e = A.union_of(np.array([5, 1, 9, 2]), np.array([7, 3, 11, 5]))
    assert (s.tolist(), e.tolist()) == ([1, 9], [7, 11])
