"""The corpus operators against brute force, on small fixtures with awkward rows."""

import collections
import math
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("agglib.llm")
from agglib.llm import decontam, html, kneser, langid, linedup, mixing, neardup, search, sets, tokens, warc  # noqa: E402
from agglib.llm.queries import tokenizer_path  # noqa: E402

DOC = "doc_id long, text string, lang string, source string, n_chars long"


def words_of(text):
    return (text or "").encode().lower().split()


def prose(rng, n, vocab=400):
    return " ".join(f"w{rng.randrange(vocab)}" for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    """Near copies, exact copies, nulls, blanks, a long text, repeated rows."""
    rng = random.Random(5)
    rows, base = [], [prose(rng, 60) for _ in range(6)]
    for i in range(60):
        words = rng.choice(base).split()
        for _ in range(rng.randrange(4)):
            words[rng.randrange(len(words))] = f"x{rng.randrange(9)}"
        rows.append((i, " ".join(words), rng.choice(["aa", "bb"]), f"s{i % 5}", None))
    rows += [(100 + i, prose(rng, 30, 5000), "aa", "s1", 3) for i in range(20)]
    rows += [(200, None, None, None, None), (201, "", "aa", None, 0), (202, " \n\t ", "bb", "s9", 3), (203, "One two", "aa", "s1", 7), (204, "one TWO", "aa", "s1", 7)]
    rows += [(205, prose(rng, 30000, 100000), "bb", "s2", 1), (None, rows[3][1], "aa", "s0", 1), (7, rows[7][1], "aa", "s0", 1), (7, rows[7][1], "aa", "s0", 1)]
    return spark.createDataFrame(rows, DOC).withColumn("rank", F.lit(1)).withColumn("__k", F.lit("clash")).withColumn("score", F.lit(9.0)).repartition(5)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


# Near duplicates


def shingles(text):
    w = words_of(text)
    return frozenset([tuple(w[i : i + 5]) for i in range(len(w) - 4)] if len(w) >= 5 else [tuple(w)] if w else [])


def test_near_duplicates_equal_brute_force(docs):
    got = collections.defaultdict(set)
    for r in neardup.near_duplicates(docs).collect():
        got[r.doc_id].add((r.n_shingles, r.component_id, r.kept))
    rows = [(r.doc_id, shingles(r.text)) for r in docs.collect()]
    up = {i: i for i, _ in rows if i is not None}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    named = [(i, s) for i, s in rows if i is not None and s]
    for i, s in named:
        for j, t in named:
            if i > j and 100 * len(s & t) >= 85 * len(s | t) and find(i) != find(j):
                a, b = sorted((find(i), find(j)))
                up[b] = a
    for i, s in rows:
        if i is not None:
            assert got[i] == {(len(s), find(i), find(i) == i)}
    assert got[None] == {(len(rows[[r[0] for r in rows].index(None)][1]), find(3), False)}


def test_keep_one_keeps_columns_and_one_row(docs):
    kept = neardup.keep_one(docs)
    assert kept.columns == docs.columns
    ids = [r.doc_id for r in kept.select("doc_id").collect()]
    assert len(ids) == len(set(ids)) and 200 in ids and 201 in ids and 205 in ids and 204 not in ids


def test_the_pipeline_links_from_eighty_percent(spark):
    import corpus_pipeline

    rng = random.Random(11)
    rows = []
    for i in range(0, 80, 2):  # one word of 60 replaced: 51 of 61 shingles agree
        words = prose(rng, 60, 10**6).split()
        rows += [(i, " ".join(words), "aa", "s", 1), (i + 1, " ".join([*words[:30], "other", *words[31:]]), "aa", "s", 1)]
    a, b = shingles(rows[0][1]), shingles(rows[1][1])
    assert 80 * len(a | b) <= 100 * len(a & b) < 85 * len(a | b)
    df = spark.createDataFrame(rows, DOC)
    assert sorted(r.doc_id for r in corpus_pipeline.near_dedup(spark, df, "").collect()) == list(range(0, 80, 2))
    assert (1 - 0.8**neardup.ROWS) ** neardup.BANDS < 1e-6
    assert neardup.near_duplicates(df, percent=85).where("kept").count() == 80


def test_keep_one_judges_rows_with_null_and_repeated_ids_by_their_texts(spark):
    rng = random.Random(12)
    own, common, long_text = [prose(rng, 20, 10**6) for _ in range(6)], prose(rng, 20, 10**6), prose(rng, 60, 10**6).split()
    near = " ".join([*long_text[:30], "other", *long_text[31:]])
    rows = [(None, t) for t in own[:3]] + [(5, t) for t in own[3:]]  # each its own group
    rows += [(None, common)] * 3 + [(None, " ".join(long_text)), (None, near)]  # null ids only: exact and near copies
    rows += [(8, own[0].upper()), (5, own[4]), (None, None), (None, ""), (9, " ")]
    df = spark.createDataFrame([(i, t, "aa", "s", 1) for i, t in rows], DOC).repartition(4)
    left = [(r.doc_id, r.text) for r in neardup.keep_one(df).collect()]
    sure = [(None, own[1]), (None, own[2]), (8, own[0].upper()), (None, common), (None, None), (None, ""), (9, " ")] + [(5, t) for t in own[3:]]
    either = {(None, " ".join(long_text)), (None, near)}
    assert sorted([x for x in left if x not in either], key=str) == sorted(sure, key=str)
    assert len([x for x in left if x in either]) == 1
    got = collections.Counter((r.doc_id, r.component_id, r.kept) for r in neardup.near_duplicates(df).collect())
    assert got[5, 5, True] == 4 and got[None, 8, False] == 1 and got[8, 8, True] == 1


def test_near_duplicates_of_nothing(empty):
    assert neardup.near_duplicates(empty).count() == 0
    assert neardup.keep_one(empty).count() == 0


def test_sketches_agree_as_the_sets_do():
    rng = np.random.default_rng(1)
    a = np.unique(rng.integers(0, 1 << 63, 3000, dtype=np.uint64))
    b = np.r_[a[:2400], np.unique(rng.integers(0, 1 << 63, 600, dtype=np.uint64))]
    both = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
    x, y, u = neardup.sketch([a, b, np.union1d(a, b)])
    assert abs((x == y).mean() - both) < 0.12
    assert (np.maximum(x, y) == u).all()  # sketches of unions are maxima
    more, fewer, n = (x > y).sum(), (x < y).sum(), np.array([3000.0])
    assert neardup.likely(np.array([more]), np.array([fewer]), n, n, both - 0.2)[0]
    assert not neardup.likely(np.array([more]), np.array([fewer]), n, n, min(0.99, both + 0.2))[0]


def test_word_hashes_split_as_the_rule_says():
    import pyarrow as pa

    texts = ["Ab  c\td\x1fe", None, "", "AB c", "é É", "x" * 5000 + " y"]
    found = {}
    for a, b, h, n in sets.word_hashes(pa.array(texts)):
        at = 0
        for i, k in zip(range(a, b), n, strict=True):
            found[i] = h[at : at + k].tolist()
            at += k
    assert [len(found[i]) for i in range(6)] == [3, 0, 0, 2, 2, 2]
    assert found[0][:2] == found[3] and found[4][0] != found[4][1]


# Lines


def edit_distance(a, b):
    p = list(range(len(b) + 1))
    for i, x in enumerate(a):
        q = [i + 1]
        for j, y in enumerate(b):
            q.append(min(q[-1] + 1, p[j + 1] + 1, p[j] + (x != y)))
        p = q
    return p[-1]


def edited(rng, line, edits):
    out = list(line)
    for _ in range(edits):
        k, o = rng.randint(0, len(out)), rng.randrange(3)
        if o == 0:
            out.insert(k, rng.choice("abcé"))
        elif k < len(out):
            if o == 1:
                out[k] = rng.choice("abcé")
            else:
                del out[k]
    return "".join(out)


def test_banded_edit_distance():
    rng = random.Random(3)
    pairs = []
    for _ in range(300):
        a = "".join(rng.choice("abc") for _ in range(rng.randint(0, 14)))
        pairs.append((a, edited(rng, a, rng.randint(0, 4))))
    assert [min(3, edit_distance(a, b)) for a, b in pairs] == linedup.within(pairs).tolist()


def test_lines_equal_brute_force(spark):
    rng = random.Random(4)
    base = ["".join(rng.choice("abcdef ") for _ in range(rng.randint(5, 60))).strip() for _ in range(40)]
    rows = [(i, "\n".join(edited(rng, rng.choice(base), rng.randint(0, 3)) for _ in range(4))) for i in range(60)]
    rows += [(900, None), (901, ""), (902, " \n \n"), (None, rows[0][1])]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("h", F.lit(1)).withColumn("line_no", F.lit("x"))
    got = {r.doc_id: tuple(r) for r in linedup.line_report(df).collect()}
    lines = [(i is None, i or 0, n, x.strip(" \t\r\x0b\x0c")) for i, t in rows for n, x in enumerate((t or "").split("\n")) if x.strip(" \t\r\x0b\x0c")]
    first = {}
    for key in sorted(lines):
        first.setdefault(key[3], key[:3])
    links, near = collections.Counter(), set()
    all_lines = list(first)
    for x in range(len(all_lines)):
        for y in range(x):
            a, b = all_lines[x], all_lines[y]
            most = linedup.edits_allowed(max(len(a), len(b)))
            if most and min(len(a), len(b)) >= linedup.SHORTEST and abs(len(a) - len(b)) <= most and edit_distance(a, b) <= most:
                links[a] += 1
                links[b] += 1
                near.add(a if first[a] > first[b] else b)
    assert links
    for i, t in rows:
        own = [k for k in lines if (k[0], k[1]) == (i is None, i or 0)]
        want = (i, len(own), sum(first[k[3]] == k[:3] and k[3] not in near for k in own), sum(links[k[3]] for k in own))
        assert got[i] == want
    cleaned = linedup.drop_lines(df)
    assert cleaned.columns == df.columns and cleaned.count() == len(rows)
    for r in cleaned.collect():
        if r.doc_id is not None and r.text is not None:
            assert len([x for x in r.text.split("\n") if x.strip()]) == got[r.doc_id][2]


def test_line_membership_names_classes_and_pairs(spark):
    line = "a line of forty characters, or some more."
    rows = [(1, f"{line}\nown line, number one"), (2, line), (3, f"x{line}\n\n{line}"), (4, line[:-2]), (5, None), (None, f"{line}\nyz{line}")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("line_no", F.lit("x"))
    got = {(r.doc_id, r.line_no): r for r in linedup.line_membership(df).collect()}
    text = {(i, n): x for i, t in rows for n, x in enumerate((t or "").split("\n")) if x} | {(5, None): None}
    assert set(got) == set(text)
    name = {text[k]: r.class_id for k, r in got.items()}
    assert all(r.class_id == name[text[k]] and (text[k] is None or r.n_chars == len(text[k])) for k, r in got.items())
    assert len(set(name.values())) == len(name)
    near = {(a, b) for a in name for b in name if a and b and a < b and edit_distance(a, b) <= linedup.edits_allowed(max(len(a), len(b)))}
    copies = collections.Counter(text.values())
    assert all(r.n_copies == copies[text[k]] and r.n_links == sum(text[k] in x for x in near) for k, r in got.items() if text[k])
    pairs = [tuple(sorted((text[k], next(x for x in name if name[x] == c)))) for k, r in got.items() for c in r.linked_earlier or []]
    assert len(near) == 4 and sorted(pairs) == sorted(near)
    assert {k for k, r in got.items() if r.kept} == {(1, 0), (1, 1)}
    assert {k for k, r in got.items() if r.linked_earlier is not None} == {(1, 0), (1, 1), (3, 0), (4, 0), (None, 1)}


def test_op1_returns_classes(spark):
    from agglib.llm.queries import op1_line_dedup

    columns = op1_line_dedup(spark, "/root/testdata/sf0.001").columns
    assert {"line_no", "class_id", "n_links", "linked_earlier"} <= set(columns)


def test_lines_of_nothing(empty):
    assert linedup.line_report(empty).count() == 0


# Decontamination


def test_decontamination_finds_planted_passages(spark, empty):
    rng = random.Random(6)
    items = [prose(rng, n, 3000) for n in (9, 13, 20, 40)]
    swap = lambda t, k: " ".join("zz" if i % 7 == k else w for i, w in enumerate(t.split()))
    rows = [(0, prose(rng, 80, 3000)), (1, f"{prose(rng, 9)} {items[2]} {prose(rng, 9)}"), (2, items[0].upper()), (3, f"a {swap(items[3], 3)} b"), (4, " ".join(items[3].split()[10:30])), (5, None), (6, ""), (None, items[1]), (7, " ".join(items[3].split()[:8])), (8, items[2]), (8, items[2])]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("item", F.lit(1)).withColumn("agreement", F.lit("x"))
    bench = spark.createDataFrame([(i, t) for i, t in enumerate(items)] + [(9, None), (10, "too short"), (None, items[0])], "item_id long, text string")
    for limit in (1 << 20, 0):  # broadcast, shuffled
        got = [(r.doc_id, r.contaminated) for r in decontam.contamination(docs, bench, broadcast_bytes=limit).collect()]
        assert sorted(got, key=str) == sorted([(0, False), (1, True), (2, True), (3, True), (4, True), (5, False), (6, False), (None, True), (7, False), (8, True), (8, True)], key=str)
    left = decontam.drop_contaminated(docs, bench)
    assert left.columns == docs.columns and sorted(r.doc_id for r in left.collect()) == [0, 5, 6, 7]
    assert decontam.contamination(empty, bench).count() == 0
    assert decontam.contamination(docs, bench.limit(0)).where("contaminated").count() == 0


def test_decontamination_equals_alignment_over_all_substitutions(spark):
    import itertools

    rng = random.Random(13)
    items = [prose(rng, n, 10**7).split() for n in (9, 10, 11, 12, 13, 16)]
    texts = []
    for item in items:
        for n in range(4):
            combos = list(itertools.combinations(range(len(item)), n))
            for places in combos if n < 3 else rng.sample(combos, 40):
                texts.append([*prose(rng, 5, 10**7).split(), *[f"z{i}" if i in places else w for i, w in enumerate(item)], *prose(rng, 5, 10**7).split()])

    def share(text, item):
        wide, best = min(13, len(item)), 0
        for offset in range(-len(item) + 1, len(text)):
            same = [text[offset + i] == w for i, w in enumerate(item) if 0 <= offset + i < len(text)]
            best = max([best, *[sum(same[k : k + wide]) for k in range(len(same) - wide + 1)]])
        return best / wide

    want = {i: max(share(t, x) for x in items) for i, t in enumerate(texts)}
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string").repartition(8)
    for some in (items, [x for x in items if len(x) > 12]):  # with several families of masks, and with one
        if some is not items:
            want = {i: max(share(t, x) for x in some) for i, t in enumerate(texts)}
        bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(some)], "item_id long, text string")
        got = {r.doc_id: (r.contaminated, r.agreement) for r in decontam.contamination(docs, bench).collect()}
        assert got == {i: (x >= 0.8, x if x >= 0.8 else 0.0) for i, x in want.items()}


# Pages


PAGE = """<!DOCTYPE html><html><head><title>no</title><style>p{}</style><script>var a="</p>";</script></head><body>
<nav><ul><li><a href=x>Home</a></li><li><a href=y>About</a></li></ul></nav><aside class="sidebar"><h3>Also</h3><p>buy this now</p></aside>
<article><h1>A &amp; B</h1><p><b>First   part &eacute;t&eacute;<br><p>Second<br>line <a href=q>linked</a> end
<p>A third paragraph with some more words in it.</article>
<div class="comments"><div class="comment"><p>Nice text, I liked it.</p></div></div><form><p>Sign up</p><input><button>Go</button></form>
<div class="cookie-notice">We use cookies.</div><footer>&copy; 2024</footer></body></html>"""


def test_pages(spark, empty):
    model = html.Model.train(html.labelled_pages(200))
    assert model.extract(PAGE) == "A & B\nFirst part été\nSecond\nline linked end\nA third paragraph with some more words in it."
    for broken in ("", None, "<", "<p", "</p></p>", "<!-- x", "<a<b>c", "<script>never ends", "<p>" * 50, "<div>" * 3000 + "deep"):
        assert isinstance(model.extract(broken), str)
    df = spark.createDataFrame([(1, "u", PAGE), (2, None, None), (None, "v", "")], "page_id long, url string, html string").withColumn("text", F.lit(1))
    got = {r.page_id: (r.text, r.n_chars) for r in html.extract_pages(df).collect()}
    assert got[2] == ("", 0) and got[None] == ("", 0) and got[1][0].startswith("A & B\n") and got[1][1] == len(got[1][0])


def test_tree_model_marginals_equal_enumeration():
    import itertools

    root, nodes = html.parse("<html><body><div class=content><p>x y z</p></div><div class=ad>buy</div></body></html>")
    model = html.Model.train(html.labelled_pages(50))
    got = model.marginals(nodes)
    at = {id(n): i for i, n in enumerate(nodes)}
    weight, total = [0.0] * len(nodes), 0.0
    for labels in itertools.product((0, 1), repeat=len(nodes)):
        s = model.prior[labels[0]]
        for n, y in zip(nodes, labels, strict=True):
            s += model.local(n)[y]
            if n.parent:
                s += model.potential(n)[labels[at[id(n.parent)]]][y]
        total += math.exp(s)
        for i, y in enumerate(labels):
            weight[i] += math.exp(s) * y
    assert np.allclose(got, [w / total for w in weight])


def test_extraction_on_other_labelled_pages():
    """Layouts of another seed: content and other blocks are told apart."""
    model = html.Model.train(html.labelled_pages(400))
    right = blocks = 0
    for _, nodes in html.labelled_pages(100, seed=99):
        for n, p in zip(nodes, model.marginals(nodes), strict=True):
            blocks += len(n.texts)
            right += len(n.texts) * ((p > 0.5) == bool(n.truth))
    assert right / blocks > 0.97


# Languages


def test_languages(spark, empty, docs):
    rng = random.Random(8)
    make = lambda letters: " ".join("".join(rng.choice(letters) for _ in range(6)) for _ in range(40))
    rows = [(i, make("abcdefg" if i % 2 else "nopqrstu"), "xx" if i % 2 else "yy", None, None) for i in range(120)]
    rows += [(500, None, "xx", None, None), (501, "12 34 !", "xx", None, None), (502, make("abcdefg"), None, None, None), (None, make("nopqrstu"), "yy", None, None)]
    df = spark.createDataFrame(rows, DOC).withColumn("lang_pred", F.lit(1)).withColumn("held_out", F.lit(True))
    got = {r.doc_id: r for r in langid.identify(df).collect()}
    for i, _, lang, *_ in rows[:120]:
        assert got[i].lang_pred == lang and 0 <= got[i].score <= 1
        assert got[i].held_out == (zlib.crc32(str(i).encode()) % 4 == 2)
    assert got[500].lang_pred == got[501].lang_pred == "und" and got[502].lang_pred == "xx" and got[None].lang_pred == "yy"
    kept = langid.keep_known(df)
    assert kept.columns == df.columns and kept.count() == len(rows) - 2
    assert langid.identify(empty).count() == 0
    nothing = langid.identify(df.withColumn("lang", F.lit(None).cast("string")))
    assert {r.lang_pred for r in nothing.collect()} == {"und"}


def test_noise_and_unlearned_languages_are_not_known(spark):
    rng = random.Random(14)
    make = lambda letters, n=40: " ".join("".join(rng.choice(letters) for _ in range(rng.randint(2, 9))) for _ in range(n))
    clean = [(i, make("abcdefg" if i % 2 else "nopqrstu", 1 if i % 10 == 0 else 40), "xx" if i % 2 else "yy", None, None) for i in range(400)]
    noise = [(1000 + i, make(letters, n), None, None, None) for i, (letters, n) in enumerate([(x, n) for x in ("абвгдежзик", "hijklmvwxyz", "abcdefghijklmnopqrstuvwxyz") for n in (3, 40, 3000)])]
    df = spark.createDataFrame(clean + noise, DOC)
    kept = {r.doc_id for r in langid.keep_known(df).collect()}
    assert len(kept & set(range(400))) >= 398 and not {i for i in kept if i >= 1000}


def test_filter_reports_all_languages_of_a_gram():
    rng = np.random.default_rng(2)
    grams = {f"l{i:02d}": rng.integers(0, 1 << 63, 500, dtype=np.uint64) for i in range(70)}  # two words of bits
    f = langid.LanguageFilter.build(grams)
    for i, lang in enumerate(f.languages):
        assert ((f.lookup(grams[lang])[i // 64] >> np.uint64(i % 64)) & np.uint64(1)).all()
    assert f.false_rate.max() < 0.01


# Language model


def test_language_model_equals_brute_force(spark, docs):
    got = collections.defaultdict(list)
    for r in kneser.language_model_scores(docs).collect():
        got[r.doc_id].append(r)
    tok = lambda t: words_of(t) + [b" E"]
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    train = [tok(t) for i, t in rows if i is not None and zlib.crc32(str(i).encode()) % 7 != 2]
    c, b = collections.Counter(), collections.Counter()
    for w in train:
        c.update(w)
        b.update(zip([b" B", *w], w, strict=False))
    n, v = sum(c.values()), len(c)
    after = collections.Counter(w for _, w in b)
    disc = lambda values: kneser.discounts([sum(1 for x in values if x == k) for k in (1, 2, 3, 4)])
    d2, d1 = disc(list(b.values())), disc(list(after.values()))
    total, follow = collections.Counter(), collections.Counter()
    for (x, _), k in b.items():
        total[x] += k
        follow[x, min(k, 3)] += 1
    pairs = sum(after.values())
    spare = sum(d1[min(x, 3)] for x in after.values()) / pairs

    def p(x, w):
        low = max(0, after[w] - d1[min(after[w], 3)]) / pairs + spare / (v + 1)
        if not total[x]:
            return low
        left = sum(d2[k] * follow[x, k] for k in (1, 2, 3)) / total[x]
        return max(0, b[x, w] - d2[min(b[x, w], 3)]) / total[x] + left * low

    assert abs(sum(p(b"w1", w) for w in c) + p(b"w1", b"never") - 1) < 1e-9
    for i, t in rows:
        w = tok(t)
        r = got[i][0]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(w), sum(c[x] > 0 for x in w), n)
        assert r.score == pytest.approx(sum(math.log10(p(x, y)) for x, y in zip([b" B", *w], w, strict=False)), rel=1e-9)
        assert r.base_score == pytest.approx(sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w), rel=1e-9)


def test_language_model_of_order_three_equals_brute_force(spark, docs):
    out = [i for i in range(900, 999) if zlib.crc32(str(i).encode()) % 7 == 2]
    held = [(out[0], "w1 w2 never w3 w4 w1", "aa", "s", 1), (out[1], "never", "aa", "s", 1)]
    df = docs.select("doc_id", "text").unionByName(spark.createDataFrame(held, DOC).select("doc_id", "text"))
    df = df.unionByName(spark.createDataFrame([(1000 + i, "w1 w2 w3") for i in range(400)], "doc_id long, text string"))  # counts over a byte
    tok = lambda t: words_of(t) + [b" E"]
    rows = [(r.doc_id, r.text) for r in df.collect()]
    train = [tok(t) for i, t in rows if i is not None and zlib.crc32(str(i).encode()) % 7 != 2]
    c, b, t3 = set(), collections.Counter(), collections.Counter()
    for w in train:
        c.update(w)
        b[b" B", w[0]] += 1  # nothing precedes a text: its first pair counts as often as it occurs
        t3.update(zip([b" B", *w], w, w[1:], strict=False))
    b.update((y, z) for _, y, z in t3)
    after = collections.Counter(w for _, w in b)
    disc = lambda values: kneser.discounts([sum(1 for x in values if x == k) for k in (1, 2, 3, 4)])
    d3, d2, d1 = disc(list(t3.values())), disc(list(b.values())), disc(list(after.values()))
    total, follow = collections.Counter(), collections.Counter()
    for counts in (b, t3):
        for key, k in counts.items():
            total[key[:-1]] += k
            follow[key[:-1], min(k, 3)] += 1
    n = sum(after.values())
    spare = sum(d1[min(x, 3)] for x in after.values()) / n

    def p(context, w):
        if not context:
            return max(0, after[w] - d1[min(after[w], 3)]) / n + spare / (len(c) + 1)
        low = p(context[1:], w)
        if not total[context]:
            return low
        counts, d = (b, d2) if len(context) == 1 else (t3, d3)
        k = counts[(*context, w)]
        return max(0, k - d[min(k, 3)]) / total[context] + sum(d[i] * follow[context, i] for i in (1, 2, 3)) / total[context] * low

    assert abs(sum(p((b"w1", b"w2"), w) for w in c) + p((b"w1", b"w2"), b"never") - 1) < 1e-9
    assert max(t3.values()) > 255
    for shard_items in (kneser.SHARD_ITEMS, 1 << 10):
        got = {(r.doc_id, r.n_tokens): r.score for r in kneser.language_model_scores(df, order=3, shard_items=shard_items).collect()}
        for i, t in rows:
            w = tok(t)
            want = sum(math.log10(p((b" B",) if k == 0 else (w[k - 2] if k > 1 else b" B", w[k - 1]), x)) for k, x in enumerate(w))
            assert got[i, len(w)] == pytest.approx(want, rel=1e-9)


def test_language_model_of_order_three_without_training_rows(spark, empty):
    one = spark.createDataFrame([(None, "a b", None, None, None)], DOC)
    assert kneser.language_model_scores(one, order=3).first().score == 0.0 and kneser.language_model_scores(empty, order=3).count() == 0


def test_language_model_without_training_rows(spark, empty):
    assert kneser.language_model_scores(empty).count() == 0
    one = spark.createDataFrame([(None, "a b", None, None, None)], DOC)
    r = kneser.language_model_scores(one).first()
    assert (r.n_tokens, r.n_known, r.train_tokens, r.score, r.base_score) == (3, 0, 0, 0.0, 0.0)


def test_hot_first_words_are_spread(spark):
    rows = [(i, " ".join(f"the w{i * 50 + j}" for j in range(50))) for i in range(100)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    one, many = kneser.train(df), kneser.train(df, shard_items=1 << 10)
    assert len(many.pairs) > len(one.pairs) and many.vocabulary.bits > one.vocabulary.bits
    a = kneser.score_rows(df, one, ["doc_id"]).orderBy("doc_id").toPandas()["score"]
    b = kneser.score_rows(df, many, ["doc_id"]).orderBy("doc_id").toPandas()["score"]
    assert np.allclose(a, b)


# Token shards


def test_token_shards_round_trip(spark, docs, empty):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_path())
    odd = spark.createDataFrame([(300, "a  b \n c  "), (301, "x <|endoftext|> y"), (302, " lead"), (303, "tab\t end\n\n"), (304, "é ü  z")], "doc_id long, text string")
    df = docs.select("doc_id", "text").unionByName(odd).withColumn("start", F.lit(1))
    shards = tokens.write_shards(df, tokenizer_path(), shard_docs=20)
    assert len(shards) > 1
    got = sorted((r.start, r.doc_id, r.n_tokens, r.ids_crc32) for r in tokens.read_shards(spark, shards).collect())
    rows = sorted([(r.doc_id is None, r.doc_id or 0, r.text) for r in df.collect()], key=lambda r: r[:2])
    at = 0
    for (null, i, text), g in zip(rows, got, strict=True):
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 0]
        assert g == (at, None if null else i, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    assert tokens.round_trip(empty, tokenizer_path()).count() == 0
    import pyarrow.fs as fs

    path = shards[0][0]
    with fs.LocalFileSystem().open_input_file(path) as f:
        reader = tokens.ShardReader(f)
        key, _, ids = next(iter(reader))
        assert (reader.get(tokens.key_value(key))[0] == ids).all() and reader.get(-12345) == []


# Search


def test_search_equals_brute_force(spark):
    rng = np.random.default_rng(3)
    rows = [(int(i), [float(x) for x in rng.integers(-3, 4, 8) / 1024]) for i in range(300)]  # many ties
    rows += [(400, None), (401, [1.0, None] * 4), (402, [float("nan")] * 8), (403, [float("inf")] * 8), (404, []), (None, [1.0] * 8), (500, [1.0, 2.0]), (600, [3.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("rank", F.lit("x")).repartition(7)
    got = collections.defaultdict(list)
    for r in search.top_k(df, F.col("vec_id") % 100 == 0, tile_rows=2, block=16).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    whole = {i: [math.floor(1024 * x) for x in v] for i, v in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)}
    for q in [i for i in whole if i % 100 == 0]:
        order = sorted((-sum(a * b for a, b in zip(whole[q], v, strict=True)), i) for i, v in whole.items() if i != q and len(v) == len(whole[q]))[:10]
        assert got[q] == [(k + 1, i, -s) for k, (s, i) in enumerate(order)]
    assert search.top_k(df.limit(0), F.lit(True)).count() == 0


def test_search_with_large_components(spark):
    df = spark.createDataFrame([(0, [3e5, 1e5]), (1, [2e5, 5e5]), (2, [1.0, 1.0])], "vec_id long, embedding array<double>")
    got = {(r.query_id, r.vec_id): r.score for r in search.top_k(df, F.lit(True)).collect()}
    assert got[0, 1] == (3 * 2 + 1 * 5) * 10**10 * 1024**2


# Archives


def test_archives_round_trip_and_salvage(spark):
    rows = [(1, "http://a/ b\n", "same"), (5, "u", "same"), (3, None, "same"), (7, "v", None), (8, "w", ""), (9, "x", "é" * 5000), (None, "n", "same"), (10, "y", "own")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit(1)).withColumn("payload", F.lit("x"))
    got = {r.page_id: tuple(r)[1:] for r in warc.round_trip(df).collect()}
    for i, _, h in rows:
        body = (h or "").encode()
        assert got[i][:2] == (len(body), warc.digest32(body))
    assert got[5][2:] == ("response", None) and got[1][2:] == got[3][2:] == got[None][2:] == ("revisit", 5)
    assert got[7][2:] == ("revisit", 8) and got[8][2:] == ("response", None) and got[10][2:] == ("response", None)
    assert warc.round_trip(df.limit(0)).count() == 0
    long_only = {r.page_id: r.revisit for r in warc.with_revisits(df, min_bytes=5).collect()}
    assert not any(long_only.values())


def test_salvage_skips_damage_and_logs_it():
    parts = [warc.gzip_member(warc.record_bytes(i, f"http://x/{i}", f"body {i} ".encode() * 40)) for i in range(6)]
    plain = warc.record_bytes(7, "http://x/7", b"plain")
    damaged = bytearray(parts[2])
    damaged[len(damaged) // 2] ^= 0xFF
    data = parts[0] + b"junk between" + parts[1] + bytes(damaged) + parts[3] + plain + plain[:-30] + parts[4] + parts[5][:50]
    s = warc.Salvage(data)
    assert [int(r.get("X-Page-ID")) for r in s] == [0, 1, 3, 7, 4]
    a = len(parts[0])
    assert s.gaps[0][:2] == (a, a + 12) and len(s.gaps) == 4 and s.gaps[-1][1] == len(data)
    assert list(warc.Salvage(b"")) == []


# Mixing


def test_mix_meets_targets(spark, docs, empty):
    rng = random.Random(9)
    rows = [(i, prose(rng, rng.choice([1, 5, 40, 200])), None, None if i % 11 == 0 else f"s{i % 4}", None) for i in range(3000)]
    df = spark.createDataFrame(rows, DOC).withColumn("size", F.lit("x")).withColumn("target", F.lit("y"))
    out = mixing.mix_report(df, block_rows=128).toPandas()
    again = mixing.mix_report(df.repartition(3), block_rows=128).toPandas()
    key = lambda x: sorted(zip(x.doc_id, x.taken, strict=True))
    assert key(out) == key(again) and len(out) == 3000
    sizes = {}
    for _, t, _, s, _ in rows:
        sizes[s] = sizes.get(s, 0) + len(t.split())
    order = sorted([s for s in sizes if s is not None]) + [None]
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    target, open_, total = {}, set(order), 1.5 * sum(sizes.values())
    while open_:
        level = (total - sum(target.values())) / sum(weight[s] for s in open_)
        full = {s for s in open_ if level * weight[s] > 2 * sizes[s]}
        for s in full or open_:
            target[s] = 2.0 * sizes[s] if full else level * weight[s]
        open_ -= full or open_
    for s, x in out.fillna({"source": ""}).groupby("source"):
        s = s or None
        assert x.source_size.iloc[0] == sizes[s] and x.target.iloc[0] == pytest.approx(target[s])
        assert abs(x.taken.sum() - target[s]) <= max(5, 0.01 * target[s])
    assert (out.taken <= 2 * out["size"]).all()
    mixed = mixing.apply_mix(df, block_rows=128)
    assert mixed.columns == df.columns and mixed.groupBy("doc_id").count().count() <= 3000
    assert sum(len(r.text.split()) for r in mixed.select("text").collect()) == out.taken.sum()
    assert mixing.mix_report(docs).count() == docs.count() and mixing.apply_mix(docs).columns == docs.columns
    assert mixing.mix_report(empty).count() == 0 and mixing.apply_mix(empty).count() == 0


# Rows that share an identifier, long values, clashing names


def clash(df):
    for name in ("__d", "__k", "__pred", "__held", "__gone", "__row", "__bad", "__text", "__key"):
        df = df.withColumn(name, F.lit("mine"))
    return df


def test_lines_of_rows_that_share_an_identifier(spark):
    own, common = "a first line that only one has", "a line that both of them hold, long enough"
    rows = [(1, f"{own}\n{common}"), (1, f"{common}\nanother line of the second"), (2, common), (None, "x of null, first of them"), (None, "y of null, quite another"), (3, "the same row twice\nin all"), (3, "the same row twice\nin all")]
    df = clash(spark.createDataFrame(rows, "doc_id long, text string")).repartition(3)
    out = linedup.drop_lines(df)
    assert out.columns == df.columns and {r["__gone"] for r in out.collect()} == {"mine"}
    left = collections.Counter((r.doc_id, r.text) for r in out.collect())
    lines = [x for (i, t), n in left.items() for _ in range(n) for x in t.split("\n") if x]
    assert sorted(lines) == sorted({x for _, t in rows for x in t.split("\n")})  # each line once, none lost
    assert left[3, "the same row twice\nin all"] == 1 and left[3, ""] == 1 and left[2, ""] == 1
    assert left[None, "x of null, first of them"] == left[None, "y of null, quite another"] == 1
    report = {r.doc_id: (r.n_lines, r.n_kept) for r in linedup.line_report(df).collect()}
    assert report == {1: (4, 3), 2: (1, 0), 3: (4, 2), None: (2, 2)}
    members = linedup.line_membership(df)
    assert members.count() == 11 and members.where("kept").count() == 7


def test_long_lines_are_compared_whole(spark):
    rng = random.Random(21)
    long = "".join(rng.choice("abcdefgh ") for _ in range(50_000))
    rows = [(i, f"q{long[:-3]}{x}{long[-2:]}q") for i, x in enumerate((long[-3], "x", "xyz", "mnopr"))]  # 1 and 2 edits from the one before, then 5
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.kept for r in linedup.line_membership(df).collect()}
    assert got == {0: True, 1: False, 2: False, 3: True}


def test_decontamination_judges_rows_by_their_texts(spark):
    rng = random.Random(22)
    item, clean = prose(rng, 20, 3000), [prose(rng, 40, 3000) for _ in range(3)]
    rows = [(None, f"a {item} b"), (None, clean[0]), (None, None), (4, clean[1]), (4, f"{item} {clean[2]}"), (5, f"{item} {clean[2]}"), (6, f"{prose(rng, 30_000, 10**6)} {item}")]
    df = clash(spark.createDataFrame(rows, "doc_id long, text string")).repartition(3)
    bench = spark.createDataFrame([(1, item), (1, None), (None, "")], "item_id long, text string")
    left = decontam.drop_contaminated(df, bench)
    assert left.columns == df.columns and sorted(((r.doc_id, r.text) for r in left.collect()), key=str) == sorted([rows[1], rows[2], rows[3]], key=str)
    got = collections.Counter((r.doc_id, r.contaminated) for r in decontam.contamination(df, bench).collect())
    assert got == {(None, True): 1, (None, False): 2, (4, False): 1, (4, True): 1, (5, True): 1, (6, True): 1}


def test_families_of_masks_cover_their_rules():
    for n in range(decontam.MIN_ITEM, 40):
        wide = min(n, 13)
        assert decontam.covers(decontam.family(n, 13, 0.8), wide, decontam.may_differ(wide, 0.8))
    assert not decontam.covers(((0, 1, 3, 4, 6, 8), (0, 2, 3, 5, 7, 8)), 13, 2)
    for window, share in ((8, 0.7), (20, 0.75), (30, 0.9)):
        assert decontam.covers(decontam.family(100, window, share), window, decontam.may_differ(window, share))


def test_families_of_near_copies_equal_brute_force(spark):
    """Many sets that share buckets and make several components, in blocks of few."""
    rng = random.Random(3)
    base, rows = [prose(rng, 60, 3000).split() for _ in range(5)], []
    for i in range(240):
        words = list(rng.choice(base))
        for _ in range(rng.choice([0, 1, 1, 2, 2, 3, 4, 5])):
            words[rng.randrange(60)] = f"x{rng.randrange(40)}"
        rows.append((i, " ".join(words)))
    sets_of, up = {i: shingles(t) for i, t in rows}, {i: i for i, _ in rows}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, s in sets_of.items():
        for j, t in sets_of.items():
            if j < i and 100 * len(s & t) >= 80 * len(s | t) and find(i) != find(j):
                a, b = sorted((find(i), find(j)))
                up[b] = a
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    for block in (256, 8):
        got = {r.doc_id: r.component_id for r in neardup.near_duplicates(df, percent=80, block_docs=block).collect()}
        assert got == {i: find(i) for i in got} and len(set(got.values())) > 20


def test_stages_keep_columns_whatever_their_names(spark, docs):
    df = clash(docs)
    bench = spark.createDataFrame([(1, "one two three four five six seven eight nine ten")], "item_id long, text string")
    for out in (langid.keep_known(df), neardup.keep_one(df), decontam.drop_contaminated(df, bench), mixing.apply_mix(df)):
        assert out.columns == df.columns
        assert {(r["__pred"], r["__held"], r["__k"]) for r in out.select("__pred", "__held", "__k").collect()} == {("mine",) * 3}


PLAIN = "some words of plain text that go on for a while until the line has enough of them"


@pytest.mark.parametrize(
    ("page", "want"),
    [
        (f"<html><body><div><h1>Title here</h1><p>{PLAIN}</p><p>{PLAIN} again</p></div></body></html>", f"Title here\n{PLAIN}\n{PLAIN} again"),
        (f"<h1>Title</h1><p>{PLAIN}</p>", f"Title\n{PLAIN}"),
        (f"<div><div>{PLAIN} and {PLAIN}</div></div>", f"{PLAIN} and {PLAIN}"),
        (f"<div>{PLAIN} and {PLAIN}</div>", f"{PLAIN} and {PLAIN}"),
        (f"<section><h2>Head</h2><p>{PLAIN}</p></section>", f"Head\n{PLAIN}"),
        (f"<table><tr><td><a href=x>Home</a><br><a href=y>News</a></td><td><h1>T</h1><p>{PLAIN}</p><p>{PLAIN}</p></td></tr></table>", f"T\n{PLAIN}\n{PLAIN}"),
        (f"<ul class=nav><li><a href=a>Home</a><li><a href=b>News</a></ul><div><div><p>{PLAIN}<ul><li>{PLAIN}<li>{PLAIN}</ul></div></div><div class=footer>(c) 2020</div>", f"{PLAIN}\n{PLAIN}\n{PLAIN}"),
    ],
)
def test_pages_without_names_or_landmarks(page, want):
    """Written by hand, in none of the layouts that the generator makes from its names."""
    assert html.Model.train(html.labelled_pages()).extract(page) == want


def test_pages_of_the_tables_equal_their_articles(spark):
    """The pages' own markup names what is the article: blocks inside it, by another parser, are the whole output."""
    from html.parser import HTMLParser

    class Article(HTMLParser):
        void = {"br", "hr", "img", "input", "meta", "link", "wbr"}
        skip = {"nav", "header", "footer", "aside", "form", "script", "style", "button", "select", "noscript", "template", "textarea", "title"}
        block = {"p", "div", "section", "h1", "h2", "h3", "h4", "ul", "ol", "li", "br", "blockquote", "pre", "table", "tr", "td", "th", "article", "main"}

        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.depth, self.off, self.out, self.run = 0, 0, [], []

        def flush(self):
            text = " ".join("".join(self.run).split())
            self.run = []
            if text:
                self.out.append(text)

        def handle_starttag(self, tag, attrs):
            if tag in self.block:
                self.flush()
            self.depth += tag == "article"
            self.off += tag in self.skip

        def handle_endtag(self, tag):
            if tag in self.block:
                self.flush()
            self.depth -= tag == "article"
            self.off -= tag in self.skip and self.off > 0

        def handle_data(self, data):
            if self.depth > 0 and not self.off:
                self.run.append(data)

    same = several = 0
    for r in html.extract_pages(spark.read.parquet("/root/testdata/sf0.001/pages.parquet").where("html LIKE '%<article%'")).join(spark.read.parquet("/root/testdata/sf0.001/pages.parquet").select(F.col("page_id").alias("p"), "html"), F.col("page_id") == F.col("p")).collect():
        a = Article()
        a.feed(r.html)
        a.flush()
        several += 1
        same += " ".join(a.out) == r.text.replace("\n", " ")
    assert several > 20 and same >= 0.9 * several


def test_parsing_takes_linear_time():
    import time

    def seconds(page):
        t = time.perf_counter()
        html.parse(page)
        return time.perf_counter() - t

    for make in (lambda n: "<div>x</p>" * n, lambda n: "<i><div>" + "<b>" * n + "</i>" * n, lambda n: "<ul>" + "<div>" * n + "<li></li>" * n, lambda n: "<div " + "a" * (50 * n) + ">x"):
        assert seconds(make(20_000)) < 40 * max(0.01, seconds(make(2_000)))


def test_long_texts_are_identified_whole():
    rng = random.Random(23)
    texts = [" ".join("".join(rng.choice("abc déİΣσ1") for _ in range(rng.randint(1, 9))) for _ in range(n)) for n in (0, 1, 3, 50, 400)] + ["...", "a", "12 ab"]
    grams = {"x": langid.gram_hashes(np.concatenate([c for c, _, _ in langid.letter_codes(texts[4])]), 3)}
    f = langid.LanguageFilter.build(grams)
    whole = f.counts(texts)
    for piece in (1, 2, 3, 5, 64):
        held, langid.PIECE = langid.PIECE, piece
        try:
            assert all((a == b).all() for a, b in zip(whole, f.counts(texts), strict=True))
        finally:
            langid.PIECE = held
    assert whole[1][7] == len(" ab ") - 2 + len(" ab ") - 3


def test_archives_keep_long_addresses_and_repeated_rows(spark):
    rows = [(1, "http://x/" + "a" * 100_000, "text"), (2, "é" * 40_000, "other"), (3, "u", "same"), (3, "u", "same"), (4, "v" * 70_000 + "\r\n\r\nWARC/1.1\r\n", "x" * 300_000)]
    df = clash(spark.createDataFrame(rows, "page_id long, url string, html string"))
    got = sorted((r.page_id, r.payload_bytes, r.record_type) for r in warc.round_trip(df).collect())
    assert got == [(1, 4, "response"), (2, 5, "response"), (3, 4, "response"), (3, 4, "response"), (4, 300_000, "response")]


def test_search_digits_equal_whole_numbers(spark):
    rng = np.random.default_rng(9)
    a, b = (np.floor(rng.normal(size=(5, 7)) * 10.0 ** rng.integers(0, 22, (5, 7))) for _ in range(2))
    want = [[(sum(int(x) * int(y) for x, y in zip(p, q, strict=True)) + 2**63) % 2**64 - 2**63 for q in b] for p in a]
    assert search._scores(a, b).tolist() == want
    rows = [(i, [float(x) for x in rng.integers(-3, 4, 4)]) for i in range(40)]
    df = clash(spark.createDataFrame(rows + rows[:10], "vec_id long, embedding array<float>"))  # repeated queries and candidates
    got = collections.defaultdict(list)
    for r in search.top_k(df, F.col("vec_id") < 20, tile_rows=3, block=4, shard_rows=1, held_mb=0).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    vectors = [(i, np.floor(1024 * np.array(v))) for i, v in rows + rows[:10]]
    for q in range(20):
        order = sorted((-int(v @ vectors[q][1]), i) for i, v in vectors if i != q)[:10]
        assert got[q] == [(i, -s) for s, i in order]


def test_token_tables_are_bounded(spark):
    e = tokens.Encoder(tokenizer_path())
    import pyarrow as pa

    rng, held = random.Random(24), tokens.CACHE_BYTES
    texts = [" ".join(f"{rng.getrandbits(60):x}" for _ in range(3000)) for _ in range(12)]
    want = [x.ids for x in e.tok.encode_batch(texts, add_special_tokens=False)]
    tokens.CACHE_BYTES = 1 << 20
    try:
        assert [x.tolist() for x in e.encode(pa.array(texts))] == want
        assert e.nbytes < 12 << 20
    finally:
        tokens.CACHE_BYTES = held


def test_language_models_without_local_copies(spark, docs, monkeypatch):
    want = sorted(r.score for r in kneser.language_model_scores(docs, order=3).collect())
    monkeypatch.setattr(kneser, "HELD_BYTES", 1 << 10)
    kneser._open.clear()
    model = kneser.train(docs.where(~kneser.held_out(F.col("doc_id")) & F.col("doc_id").isNotNull()), order=3, shard_items=1 << 10)
    paths = [p for p, _ in model.triples if p]
    assert len(paths) > 1 and all((kneser._map_file(f"file:{p}") == kneser._map_file(p)).all() for p in paths)
    assert sum(a.nbytes for a, held in kneser._open.values() if held) <= max(kneser._map_file(p).nbytes for p in paths) + kneser.HELD_BYTES
    got = sorted(r.score for r in kneser.score_rows(docs, model, ["doc_id"]).collect())
    assert np.allclose(got, want)
