"""The training-data operators on small fixtures: brute force, round trips, and odd rows."""

from __future__ import annotations

import math
import random
import time
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapmine.llm import boosting, chat_format, class_lm, components, dom, html_text, language_id, mixing, near_dup, packing, reply_trees, url_rules, vector_search

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def prose(r: random.Random, n: int) -> str:
    return " ".join(r.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty, blank and very long texts, repeated rows."""
    r = random.Random(5)
    long = prose(r, 60_000)
    rows = [(1, "", "en", "a", 0), (2, None, None, None, None), (3, " \t\n", "fr", "a", 3), (4, long, "en", "b", len(long)), (5, "one two", "en", "a", 7), (5, "one two", "en", "a", 7), (None, "no id here at all", "en", "b", 1), (7, "Ünïcödé 漢字 🙂 text", "de", None, 5), (8, "12 34 !!", "en", "c", 1)]
    return spark.createDataFrame(rows, DOCS).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


# --- language identification ---


def test_languages_are_told_apart(spark):
    r = random.Random(1)
    kinds = {"aa": "ka ri to mu ne so".split(), "bb": "zwei drum schn opf ungl eit".split()}
    make = lambda k, n: " ".join("".join(r.choice(kinds[k]) for _ in range(r.randint(1, 4))) for _ in range(n))
    rows = [(i, make(k, r.choice([3, 30, 300])), k, "s", 0) for i, k in enumerate(["aa", "bb"] * 100)]
    docs = spark.createDataFrame(rows, DOCS)
    model = language_id.fit(docs.filter("doc_id < 120"))
    got = language_id.identify(docs.filter("doc_id >= 120"), model).agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0]
    assert got >= 0.97


def test_language_of_odd_rows(odd, none):
    model = language_id.fit(odd)
    rows = language_id.identify(odd, model).collect()
    assert len(rows) == 9
    by = {r["doc_id"]: r for r in rows}
    for i in (1, 2, 3, 8):
        assert by[i]["lang_pred"] == "und" and by[i]["rejected"] and by[i]["score"] == 0
    assert all(0 <= r["score"] <= 1 for r in rows)
    assert language_id.identify(none, model).count() == 0
    assert language_id.fit(none).languages == ()
    clash = odd.withColumn("lang_pred", F.lit("x")).withColumn("score", F.lit("y"))
    assert dict(language_id.identify(clash, model).dtypes)["score"] == "double"


# --- chat format and reply trees ---


def test_template_round_trip():
    r = random.Random(2)
    bits = [*chat_format.CONTROL, chat_format.MARK, "<", "[", "|", "\n", "\\", "a", "<|im_", "end|>", "S", "<s", ">"]
    for _ in range(3000):
        turns = [(r.choice(["user", "assistant", "sys\ntem", "", "<s>\\n"]), "".join(r.choice(bits) for _ in range(r.randint(0, 12)))) for _ in range(r.randint(1, 4))]
        text, spans = chat_format.render(turns)
        assert chat_format.parse(text) == turns
        assert chat_format.masked(text, spans) == "".join(t for role, t in turns if role == "assistant")
        bare = text.replace(chat_format.START, "").replace(chat_format.END, "")
        assert not any(c in chat_format.escape(t) for _, t in turns for c in chat_format.CONTROL) and bare is not None


def test_all_paths_of_a_tree(spark):
    r = random.Random(3)
    rows = []
    for tree in (1, 2, None):
        for node in range(40):
            rows.append((tree, node, r.randrange(node) if node and r.random() < 0.95 else None, r.random(), r.choice(["user", "assistant"]), f"t{node}"))
    messages = spark.createDataFrame(rows, "tree long, node long, parent long, score double, role string, text string")
    want = {}
    for tree in (1, 2, None):
        up = {n: p for t, n, p, *_ in rows if t == tree}
        for leaf in set(up) - set(up.values()):
            path, at = [], leaf
            while at is not None:
                path.append(at)
                at = up[at]
            want[tree, leaf] = path[::-1]
    got = {(r["tree"], r["leaf"]): [int(t[1:]) for _, t in chat_format.parse(r["formatted"])] for r in reply_trees.conversations(messages).collect()}
    assert got == want
    best = reply_trees.conversations(messages, best=1).collect()
    score = {(t, n): s for t, n, _, s, *_ in rows}
    for tree in (1, 2, None):
        top = max((k for k in want if k[0] == tree), key=lambda k: (np.mean([score[tree, n] for n in want[k]]), -k[1]))
        assert [r["leaf"] for r in best if r["tree"] == tree] == [top[1]]


def test_long_chain_cycles_and_orphans(spark):
    chain = [(1, n, n - 1 if n else None, 0.0, "user", str(n)) for n in range(300)]
    loop = [(2, 0, 1, 0.0, "user", "a"), (2, 1, 0, 0.0, "user", "b"), (2, 2, 1, 0.0, "user", "c"), (3, 5, 99, None, None, None), (3, None, 5, 0.0, "user", "lost"), (4, 1, 1, 0.0, "user", "self")]
    messages = spark.createDataFrame(chain + loop + loop[3:4], "tree long, node long, parent long, score double, role string, text string")
    rows = {r["tree"]: r for r in reply_trees.conversations(messages).collect()}
    assert set(rows) == {1, 3}
    assert [t for _, t in chat_format.parse(rows[1]["formatted"])] == [str(n) for n in range(300)]
    assert rows[3]["n_turns"] == 1
    assert reply_trees.conversations(messages.limit(0)).count() == 0


# --- URL rules ---


def test_explicit_rules_and_odd_urls(spark):
    urls = ["http://www.EXAMPLE.net/en/1", "https://a.b.net/x", "http://example.com/de/", "http://example.com", "http://x.org/fr/a?b#c", None, "no scheme", "://h/p", "http://notexample.com/de/x", "http://net", "http://net/"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumn("host", F.lit("clash"))
    labels = spark.createDataFrame([(None, None, None), (1, 1, None)], "doc_id long, quality int, toxic int")
    rules = [("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/")]
    got = {r["page_id"]: r for r in url_rules.judge(pages, labels, rules).collect()}
    assert [got[i]["rule"] for i in range(11)] == ["example.net/en/", "net/", "example.com/de/", None, "org/fr/", None, None, None, None, None, "net/"]
    assert got[0]["host"] == "www.example.net" and got[7]["host"] == "h" and got[5]["host"] == "" and got[6]["path"] == ""
    assert {r["verdict"] for r in got.values()} == {"allow", "block"}
    assert url_rules.judge(pages.limit(0), labels, rules).count() == 0


def test_mined_rules_block(spark):
    rows = [(i, f"https://{'bad' if i % 3 == 0 else 'good'}{i % 2}.example.org/{'ads' if i % 3 == 0 else 'news'}/{i}") for i in range(300)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, int(i % 3 == 0)) for i in range(0, 200)], "doc_id long, quality int, toxic int")
    got = {r["page_id"]: r["verdict"] for r in url_rules.judge(pages, labels, [], min_confidence=0.9).collect()}
    assert all((got[i] == "block") == (i % 3 == 0) for i in range(300))


def test_rules_need_a_count_not_a_share(spark):
    parts = ["a", "b", "c", "d"]
    sets = [[p for p in parts if p != gone] for gone in parts]
    rows = [f"https://{'spam' if i % 100 == 0 else 'fine'}.example.org/{'x' if i % 100 == 0 else 'y'}/{i}" for i in range(1200)]
    rows += [f"https://long.example.com/{'/'.join(s)}/{i}" for s in sets for i in range(12)] + [f"https://long.example.com/a/b/c/d/{i}" for i in range(12)]
    bad = {i for i in range(1200) if i % 100 == 0} | set(range(len(rows) - 12, len(rows)))
    pages = spark.createDataFrame(list(enumerate(rows)), "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, int(i in bad)) for i in range(len(rows))], "doc_id long, quality int, toxic int")
    got = {r["page_id"]: r["verdict"] for r in url_rules.judge(pages, labels, [], min_confidence=0.9).collect()}
    assert {i for i, v in got.items() if v == "block"} == bad


# --- class language model ---


def test_base_and_class_scores(spark):
    r = random.Random(4)
    animal, verb, thing = "cat dog cow hen fox".split(), "eats sees likes finds".split(), "corn grass meat bread rare".split()
    texts = [" ".join(w for _ in range(r.randint(1, 6)) for w in (r.choice(animal), r.choice(verb), r.choice(thing) + r.choice(["", "."]))) for _ in range(400)]
    texts += [None, "", "Unseen wörds HERE", texts[0]]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("held_out", F.col("doc_id") % 5 == 1)
    train = docs.filter("not held_out").select(F.col("text").cast("binary").alias("text"))
    model, counts = class_lm.fit(train, clustered=12, buckets=8, classes=6, broadcast_words=10)
    rows = class_lm.score(docs, model, counts, keep=["doc_id", "held_out"]).collect()
    assert len(rows) == len(texts)
    tokens = {i: (t or "").encode().lower().split() + [b""] for i, t in enumerate(texts)}
    c = Counter(w for i, t in tokens.items() if i % 5 != 1 for w in t)
    n, v = sum(c.values()), len(c)
    for row in rows:
        own = tokens[row["doc_id"]]
        assert row["n_tokens"] == len(own) and row["n_known"] == sum(c[w] > 0 for w in own) and row["train_tokens"] == n
        assert row["base_score"] == pytest.approx(sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in own))
    held = [r for r in rows if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held) + 50


def test_class_probabilities_sum_to_one(spark):
    texts = spark.createDataFrame([("a b a c.",), ("b a d",), ("c. a",)], "text string").select(F.col("text").cast("binary").alias("text"))
    model, counts = class_lm.fit(texts, clustered=2, buckets=4, classes=4, broadcast_words=3)
    assert np.allclose((10.0**model.log_next).sum(axis=1), 1.0)
    known = {bytes(r["word"]): r["c"] for r in counts.collect()}
    by_class: dict[int, float] = {}
    for w, c in known.items():
        item = model.items.end if not w else (model.items.item[model.items.number[w]] if w in model.items.number else model.items.of_other(w))
        k = int(model.class_of[item])
        by_class[k] = by_class.get(k, 0) + (c + 0.5) / 10 ** model.log_room[k]
    open_classes = set(model.class_of[model.items.first : model.items.end].tolist())
    for k, total in by_class.items():
        assert total + (0.5 / 10 ** model.log_room[k] if k in open_classes else 0) == pytest.approx(1.0)


def test_words_beyond_the_core_are_exchanged(spark):
    r = random.Random(6)
    kinds = [[f"{k}{i}end" for i in range(30)] for k in "abc"]
    texts = [" ".join(r.choice(kinds[(j + n) % 3]) for j in range(12)) for n in range(300)]
    train = spark.createDataFrame([(t,) for t in texts], "text string").select(F.col("text").cast("binary").alias("text"))
    model, words = class_lm.fit(train, core=5, buckets=4, classes=6, broadcast_words=20)
    rows = words.collect()
    c = Counter(w for t in texts for w in t.split())
    assert {bytes(x["word"]).decode(): x["c"] for x in rows if x["word"]} == c and sorted(x["id"] for x in rows if x["id"] is not None) == list(range(len(model.items.number)))
    # all words end alike, so buckets can't tell the three kinds apart; their neighbours do
    of = {bytes(x["word"]).decode(): x["k"] for x in rows if x["word"]}
    assert all(model.word_class[x["id"]] == x["k"] for x in rows if x["id"] is not None)
    seen = Counter((w[0], of[w]) for w in of)
    assert sum(max(n for (_, k), n in seen.items() if k == j) for j in set(of.values())) >= 85
    room = {k: sum(c[w] + 0.5 for w in of if of[w] == k) for k in set(of.values())}
    unseen = set(model.class_of[model.items.first : model.items.end].tolist())
    assert all(10 ** model.log_room[k] == pytest.approx(n + 0.5 * (k in unseen)) for k, n in room.items())
    assert np.allclose((10.0**model.log_next).sum(axis=1), 1.0)
    # scores, and the class bigrams behind them, counted again one by one
    between = Counter()
    for t in texts:
        line = [0, *(of[w] for w in t.split()), 0]
        between.update(zip(line, line[1:]))
    table = np.array([[between[a, b] for b in range(6)] for a in range(6)], float)
    share = (table.sum(axis=0) + 1) / (table.sum() + 6)
    assert np.allclose(10.0**model.log_next, (table + 5 * share) / (table.sum(axis=1)[:, None] + 5))
    docs = spark.createDataFrame([(0, texts[0]), (1, texts[1] + " newword " + texts[2])], "doc_id long, text string")
    got = {x["doc_id"]: x for x in class_lm.score(docs, model, words, keep=["doc_id"]).collect()}
    line = [0, *(of[w] for w in texts[0].split()), 0]
    want = sum(model.log_next[a, b] - model.log_room[b] for a, b in zip(line, line[1:])) + sum(math.log10(c[w] + 0.5) for w in texts[0].split()) + math.log10(300.5)
    assert got[0]["score"] == pytest.approx(want) and got[1]["n_known"] == 25 and got[1]["n_tokens"] == 26
    n = sum(c.values()) + 300
    assert got[1]["base_score"] == pytest.approx(sum(math.log10(x + 0.5) for x in [*(c[w] for w in (texts[1] + " newword " + texts[2]).split()), 300]) - 26 * math.log10(n + 0.5 * 92))


def test_clashing_names_are_kept(spark):
    texts = ["a b a c", "b a d", None]
    docs = spark.createDataFrame([(i, t, "x", "y", "z", i) for i, t in enumerate(texts)], "word long, text string, line string, kept string, score string, `a b` int")
    got = class_lm.fit_and_score(docs, F.col("word") < 2, keep=["word", "line", "kept", "score", "a b"])
    rows = {r["word"]: r for r in got.collect()}
    assert got.columns == ["word", "line", "kept", "a b", *class_lm.RESULTS] and rows[1]["line"] == "x" and rows[2]["a b"] == 2
    model, words = class_lm.fit(docs.filter("word < 2").select(F.col("text").cast("binary").alias("text")))
    alone = {r["word"]: r["score"] for r in class_lm.score(docs, model, words, keep=["word"]).collect()}
    assert all(rows[i]["score"] == pytest.approx(alone[i]) for i in alone) and rows[2]["n_tokens"] == 1


def test_frequent_words_are_sent_as_counts(spark, monkeypatch):
    r = random.Random(8)
    texts = [" ".join(r.choice("abcdefgh") * r.randint(1, 2) for _ in range(40)) for _ in range(50)]
    train = spark.createDataFrame([(t,) for t in texts], "text string").select(F.col("text").cast("binary").alias("text"))
    found = []
    for many in (0, 128):
        monkeypatch.setattr(class_lm, "MANY", many)
        model, words = class_lm.fit(train, core=2, buckets=2, classes=4, broadcast_words=10)
        found.append((sorted((bytes(x["word"]), x["c"], x["k"]) for x in words.collect()), model.log_next.tolist()))
    assert found[0] == found[1]


def test_class_model_of_nothing(none, odd):
    empty = none.select(F.col("text").cast("binary").alias("text"))
    model, counts = class_lm.fit(empty)
    assert class_lm.score(odd.select("doc_id", "text"), model, counts, keep=["doc_id"]).count() == 9
    assert class_lm.score(none.select("doc_id", "text"), model, counts, keep=["doc_id"]).count() == 0


# --- mixing ---


def test_targets_by_water_filling(spark):
    sizes = {"a": 10, "b": 1000, "c": 500, "d": 7, None: 2000, "e": 0}
    sized = spark.createDataFrame([(s, n) for s, n in sizes.items()], "source string, size long")
    got = {r["mix_source"]: r for r in mixing.source_targets(sized, "size", "source").collect()}
    order = sorted((s for s in sizes if s is not None)) + [None]
    weight = {s: i % 3 + 1 for i, s in enumerate(order)}
    target, free, left = {}, set(sizes), float(sum(sizes.values()))
    while free:
        share = left / sum(weight[s] for s in free)
        over = {s for s in free if share * weight[s] > 3 * sizes[s]}
        if not over:
            target |= {s: share * weight[s] for s in free}
            break
        target |= {s: 3.0 * sizes[s] for s in over}
        left -= sum(3 * sizes[s] for s in over)
        free -= over
    for s in sizes:
        assert got[s]["target"] == pytest.approx(target[s]) and got[s]["weight"] == weight[s]
        assert got[s]["rate"] <= 3


def test_mix_takes_near_the_target(spark, odd, none):
    r = random.Random(6)
    rows = [(i, prose(r, r.randint(1, 60)), "en", r.choice("aaaab"), 0) for i in range(600)]
    docs = spark.createDataFrame(rows, DOCS)
    plan = mixing.plan_mix(docs)
    for row in plan.groupBy("source").agg(F.sum(F.col("mix_size") * F.col("mix_copies")).alias("taken"), F.max("mix_target").alias("target"), F.max("mix_copies").alias("most")).collect():
        assert row["taken"] == pytest.approx(row["target"], rel=0.02) and row["most"] <= 3
    assert mixing.mix(docs).count() == plan.agg(F.sum("mix_copies")).first()[0]
    assert mixing.plan_mix(odd).count() == 9 and mixing.mix(odd).columns == odd.columns
    assert mixing.plan_mix(none).count() == 0 and mixing.mix(none).count() == 0


def test_mix_keeps_columns_of_any_name(spark):
    names = ["mix_rate", "mix_target", "mix_turn", "mix_source_size", "goal_source", "mix_key", "mix_goal", "mix_plan", "mix_copies", "mix_size", "rate", "turn"]
    docs = spark.createDataFrame([(i, "a b c", "s", *range(len(names))) for i in range(20)], "doc_id long, text string, source string, " + ", ".join(f"{n} long" for n in names))
    rows = mixing.mix(docs).collect()
    assert len(rows) == 20 and all([r[n] for n in names] == list(range(len(names))) for r in rows)
    plan = mixing.plan_mix(docs).collect()
    assert all(r["mix_size"] == 3 and r["mix_source_size"] == 60 and r["mix_copies"] == 1 and r["goal_source"] == 4 and r["mix_rate"] == 0 for r in plan)


# --- HTML ---


def test_extraction_of_generated_pages():
    writer, model = html_text._Writer(77), html_text.trained()
    same = 0
    for _ in range(60):
        source = writer.page()
        page = dom.read(source, labelled=True)
        want = dom.text_of(page, [True, *(x != 0 for x in page.label[1:])])
        same += html_text.texts_of([source], model)[0] == want
    assert same >= 54


def test_extraction_of_broken_markup(spark):
    html = '<html><head><title>x</title><script>var t="</p>";</script><body><nav><ul><li><a href="/">home</a><li><a href="/b">more</a></ul></nav><div class="ad">buy now</div><article><h1>Title &amp; more</h1><p><b>First  part<br>second.<p>Tom &lt;3 &#233;t&eacute; &am &quot;x&quot; and so on, for a while longer.</p>\n\n<p></p></article><footer>&copy; us</footer>'
    pages = spark.createDataFrame([(1, html), (2, None), (3, ""), (4, "plain"), (5, "<" * 50), (6, "<p" + " a" * 1000), (1, html)], "page_id long, html string").withColumn("main_text", F.lit(1))
    rows = html_text.extract(pages).collect()
    assert len(rows) == 7
    got = {r["page_id"]: r["main_text"] for r in rows}
    assert got[1] == 'Title & more First part second. Tom <3 été &am "x" and so on, for a while longer.'
    assert got[2] == "" and got[3] == ""
    assert html_text.extract(pages.limit(0)).count() == 0


def test_decoding_is_ancestor_closed():
    page = dom.read("<div><p>a<b>c</b></p><ul><li>d</li></ul></div>")
    r = np.random.default_rng(1)
    for _ in range(50):
        kept = html_text.decode(page, r.normal(size=len(page.tag)))
        assert all(kept[page.parent[i]] for i in range(1, len(kept)) if kept[i])


def test_boosting_learns_a_rule():
    r = np.random.default_rng(2)
    x = r.normal(size=(3000, 4))
    y = ((x[:, 0] > 0.3) ^ (x[:, 2] < 0)).astype("float64")
    model = boosting.fit(x[:2000], y[:2000], trees=30, depth=3)
    assert ((model.score(x[2000:]) > 0) == (y[2000:] > 0)).mean() > 0.95


# --- vectors ---


def vectors(spark, seed=3, n=400, dim=16):
    r = np.random.default_rng(seed)
    rows = [(i, [float(v) for v in r.normal(size=dim)]) for i in range(n)]
    rows += [(n + i, rows[7][1]) for i in range(30)]  # copies of one vector
    rows += [(1000, None), (1001, [1.0, None]), (1002, [float("nan")] * dim), (1003, [float("inf")] * dim), (1004, [0.0] * dim), (1005, []), (1006, [1.0, 2.0]), (None, rows[0][1]), (20, rows[20][1])]
    return spark.createDataFrame(rows, "vec_id long, embedding array<double>"), rows


def brute(rows, step, k, measure, zero):
    good = [(i, np.array(v, "float64")) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v) and (zero or any(v))]
    out = set()
    for at, (q, v) in enumerate(good):
        if q % step:
            continue
        found = sorted((measure(v, w), i) for n, (i, w) in enumerate(good) if n != at and len(w) == len(v))[:k]
        out |= {(q, n + 1, i, round(float(s), 9)) for n, (s, i) in enumerate(found)}
    return out


def test_exact_search_equals_brute_force(spark):
    df, rows = vectors(spark)
    got = {(r[0], r[1], r[2], round(-float(r[3]), 9)) for r in vector_search.top_inner_products(df, df.filter("vec_id % 20 = 0"), 5).collect()}
    assert got == brute(rows, 20, 5, lambda a, b: -float(np.floor(256 * a) @ np.floor(256 * b)), True)


def test_nearest_equals_brute_force(spark):
    df, rows = vectors(spark)
    got = {(r[0], r[1], r[2], round(r[3], 9)) for r in vector_search.nearest(df, df.filter("vec_id % 20 = 0"), 10).collect()}
    assert got == brute(rows, 20, 10, lambda a, b: math.sqrt(((a - b) ** 2).sum()), False)
    assert vector_search.nearest(df.limit(0), df.limit(0), 10).count() == 0


def test_other_rows_of_the_querys_id_are_candidates(spark):
    a, b, c = [1.0, 0.0], [0.9, 0.1], [0.0, 1.0]
    df = spark.createDataFrame([(50, a, 1), (50, b, 1), (1, c, 1), (100, a, 2), (100, a, 2)], "vec_id long, embedding array<double>, rank int")
    rows = vector_search.nearest(df, df.filter("vec_id % 50 = 0"), 10).collect()
    assert sorted((r["query_id"], r["rank"], r["vec_id"]) for r in rows) == sorted(
        [(50, 1, 100), (50, 2, 100), (50, 3, 50), (50, 4, 1)] + [(50, 1, 50), (50, 2, 100), (50, 3, 100), (50, 4, 1)] + 2 * [(100, 1, 50), (100, 2, 100), (100, 3, 50), (100, 4, 1)]
    )
    rows = vector_search.top_inner_products(df, df.filter("vec_id = 50"), 2).collect()
    assert sorted((r["rank"], r["vec_id"], r["score"]) for r in rows) == [(1, 50, 256 * 230), (1, 100, 65536), (2, 100, 256 * 230), (2, 100, 65536)]


def test_components_of_any_size(spark):
    rows = [(0, [1e300, 2.0**60]), (1, [1.7e308, -1.0]), (2, [-1e300, 3.0]), (3, [2.0**50, 2.0**50]), (4, [0.5, 0.25]), (5, [-1e-9, 5.0]), (6, [2.0**47, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {(r[0], r[1], r[2], r[3]) for r in vector_search.top_inner_products(df, df, 4).collect()}
    whole = {i: [int(x) * 256 if abs(x) > 2**53 else math.floor(256 * x) for x in v] for i, v in rows}
    want = set()
    for q, v in whole.items():
        best = sorted((-max(-(2**63), min(2**63 - 1, sum(a * b for a, b in zip(v, w)))), i) for i, w in whole.items() if i != q)[:4]
        want |= {(q, n + 1, i, -s) for n, (s, i) in enumerate(best)}
    assert got == want


def test_tiles_of_salted_queries(spark, monkeypatch):
    for name, value in (("BROADCAST_BYTES", 0), ("SALT_BYTES", 20_000), ("QUERY_BLOCK", 4), ("CANDIDATE_BLOCK", 16), ("HELD_QUERIES", 6)):
        monkeypatch.setattr(vector_search, name, value)
    df, rows = vectors(spark, seed=5)
    got = {(r[0], r[1], r[2], round(r[3], 9)) for r in vector_search.nearest(df, df.filter("vec_id % 20 = 0"), 10).collect()}
    assert got == brute(rows, 20, 10, lambda a, b: math.sqrt(((a - b) ** 2).sum()), False)
    got = {(r[0], r[1], r[2], round(-float(r[3]), 9)) for r in vector_search.top_inner_products(df, df.filter("vec_id % 20 = 0"), 5).collect()}
    assert got == brute(rows, 20, 5, lambda a, b: -float(np.floor(256 * a) @ np.floor(256 * b)), True)


def test_large_components(spark):
    rows = [(i, [float(2 ** (i // 2)), -float(3 * i)]) for i in range(0, 40, 2)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {(r[0], r[1], r[2]) for r in vector_search.top_inner_products(df, df.filter("vec_id < 20"), 3).collect()}
    ints = {i: [int(math.floor(256 * x)) for x in v] for i, v in rows}
    want = set()
    for q in range(0, 20, 2):
        best = sorted((-sum(a * b for a, b in zip(ints[q], w)), i) for i, w in ints.items() if i != q)[:3]
        want |= {(q, n + 1, i) for n, (_, i) in enumerate(best)}
    assert got == want


# --- near-duplicates ---


def sets_of(texts, words):
    out = {}
    for i, t in texts:
        w = (t or "").encode().lower().split()
        out[i] = {tuple(w[j : j + words]) for j in range(len(w) - words + 1)} if len(w) >= words else ({tuple(w)} if w else set())
    return out


def components_of(texts, words, percent):
    sets, up = sets_of(texts, words), {i: i for i, _ in texts}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = [i for i, _ in texts]
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = top(a), top(b)
                up[max(x, y)] = min(x, y)
    return {i: top(i) for i in ids}, sets


@pytest.mark.parametrize("words, percent", [(3, 85), (5, 80)])
def test_near_duplicates_equal_brute_force(spark, words, percent):
    r = random.Random(9)
    vocabulary = [f"w{i}" for i in range(2000)]
    texts = []
    for _ in range(25):
        base = [r.choice(vocabulary) for _ in range(r.choice([2, 7, 20, 80, 400]))]
        for _ in range(r.randint(1, 30)):
            own = list(base)
            for _ in range(r.choice([0, 0, 1, 2, len(base) // 40, len(base) // 15])):
                own[r.randrange(len(own))] = r.choice(vocabulary)
            texts.append((len(texts), " ".join(own).upper() if r.random() < 0.2 else " ".join(own)))
    texts += [(len(texts) + i, t) for i, t in enumerate([None, "", " ", "a", "a", "a b", "A  b"])]
    want, sets = components_of(texts, words, percent)
    rows = near_dup.near_duplicates(spark.createDataFrame(texts, "doc_id long, text string"), words=words, percent=percent).collect()
    assert {r["doc_id"]: r["component_id"] for r in rows} == want
    assert {r["doc_id"]: r["n_shingles"] for r in rows} == {i: len(s) for i, s in sets.items()}
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in rows)


def test_large_buckets_are_tiled(spark, monkeypatch):
    r = random.Random(10)
    base = [f"w{r.randrange(500)}" for _ in range(60)]
    texts = []
    for i in range(90):
        own = list(base)
        own[r.randrange(60)] = f"x{i}"
        texts.append((i, " ".join(own)))
    monkeypatch.setattr(near_dup, "CHUNK_DOCS", 8)
    want, _ = components_of(texts, 3, 85)
    rows = near_dup.near_duplicates(spark.createDataFrame(texts, "doc_id long, text string"), words=3, percent=85).collect()
    assert {r["doc_id"]: r["component_id"] for r in rows} == want


def test_sketches_estimate_jaccard():
    shingle = near_dup.Shingler(1)
    a, b = shingle(" ".join(f"t{i}" for i in range(3000)).encode()), shingle(" ".join(f"t{i}" for i in range(600, 3600)).encode())
    guess, n = near_dup.estimated(near_dup.registers(a), near_dup.registers(b))
    assert guess == pytest.approx(2400 / 3600, abs=0.15) and n == near_dup.BUCKETS


def test_members_without_a_near_partner_are_not_read(spark):
    shingle = near_dup.Shingler(1)
    line = lambda a, b: shingle(" ".join(f"t{i}" for i in range(a, b)).encode())
    sets = [line(0, 2000), line(100, 2100), line(1500, 3500), line(5000, 7000), line(0, 500), line(7, 9), line(8, 10)]
    left = near_dup.hopeful(np.arange(7), np.zeros(7, "int64"), np.array([len(s) for s in sets]), np.stack([near_dup.registers(s) for s in sets]), 85)
    assert left.tolist() == [True, True, False, False, False, True, True]
    one = near_dup.hopeful(np.zeros(7, "int64"), np.zeros(7, "int64"), np.array([len(s) for s in sets]), np.stack([near_dup.registers(s) for s in sets]), 85)
    assert not one.any()


def test_dropping_keeps_columns_of_any_name(spark):
    docs = spark.createDataFrame([(1, "a b c d e f", 5, 6, 7), (2, "a b c d e f", 5, 6, 7), (3, None, 1, 1, 1)], "doc_id long, text string, rep long, row long, near_dup_row long")
    assert sorted(tuple(r) for r in near_dup.drop_near_duplicates(docs).collect()) == [(1, "a b c d e f", 5, 6, 7), (3, None, 1, 1, 1)]


def test_near_duplicates_of_odd_rows(odd, none):
    rows = near_dup.near_duplicates(odd).collect()
    assert len(rows) == 9 and {r["n_shingles"] for r in rows if r["doc_id"] in (1, 2, 3)} == {0}
    kept = near_dup.drop_near_duplicates(odd).collect()
    assert sorted(str(r["doc_id"]) for r in kept) == sorted(["1", "2", "3", "4", "5", "7", "8", "None"])
    assert near_dup.near_duplicates(none).count() == 0


def test_rows_that_share_an_id_are_judged_apart(spark):
    r = random.Random(12)
    a, b, c, d = (prose(r, 60) for _ in range(4))
    rows = [(None, a), (None, b), (None, b + " tail"), (5, c), (5, d), (8, c), (9, d + " tail"), (6, ""), (6, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = near_dup.drop_near_duplicates(docs).collect()
    assert sorted(str((x["doc_id"], x["text"])) for x in kept if x["text"] not in (b, b + " tail")) == sorted(str(x) for x in [(None, a), (5, c), (5, d), (6, ""), (6, None)])
    assert sum(x["text"] in (b, b + " tail") for x in kept) == 1
    found = near_dup.near_duplicates(docs).collect()
    assert len(found) == len(rows) and sum(x["kept"] for x in found) == 6
    assert all(x["component_id"] == 5 and not x["kept"] for x in found if x["doc_id"] in (8, 9))



def test_components_of_a_long_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(0, 60)] + [(100, 101), (5, 5)], "u long, v long")
    got = {r["node"]: r["component"] for r in components.components(edges).collect()}
    assert got == {**{i: 0 for i in range(61)}, 100: 100, 101: 100}


def said_in(source: str) -> str:
    return dom.text_of(page := dom.read(source), [True] * len(page.tag))


def test_stray_quotes_do_not_swallow_text():
    assert said_in('<p class="x"">one "two"</p><p>three</p>') == 'one "two" three'
    assert said_in("<p title=don't>one</p><p>it's two</p>") == "one it's two"
    assert said_in('<p title="a > b" data-x=\'>\'>one</p>') == "one"
    assert said_in("<p>one</p>2 < 3 <b") == "one 2 < 3 <b" and said_in("<p>one</p>two</ three") == "one two"


@pytest.mark.parametrize("source", ["<div>" * 50_000 + "x", "<div>" * 20_000 + "</section>" * 50_000 + "x", "x" + "<a " * 50_000, "x<a b='" * 20_000])
def test_broken_pages_are_read_in_one_pass(source):
    began = time.time()
    assert said_in(source).startswith("x")
    assert time.time() - began < 20


# --- packing ---


def test_packing_places(spark, odd, none):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.vocabulary_path("byte_bpe_50k.json"))
    rows = packing.pack_documents(odd, size=64, open_bins=4).collect()
    texts = {r["doc_id"]: r["text"] or "" for r in odd.collect()}
    by_doc: dict = {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
    for doc, text in texts.items():
        ids = np.array(tokenizer.encode(text, add_special_tokens=False).ids + [0], "<u4")
        own = sorted({(r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in by_doc[doc]})
        assert [p[0] for p in own] == list(range(len(own))) and sum(p[2] for p in own) == len(ids)
        assert all(p[2] == 64 for p in own[1:])
        assert all(zlib.crc32(ids[s : s + n].tobytes()) == c for _, s, n, c in own)
    places: dict = {}
    for r in rows:
        places.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in places.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 64
    assert len(by_doc[5]) == 2  # repeated rows are packed twice
    assert packing.pack_documents(none).count() == 0


def test_open_bins_are_bounded_and_tight():
    r = random.Random(12)
    bins, sizes = packing.OpenBins(100, 5), []
    for _ in range(2000):
        n = r.randint(1, 100)
        at, offset = bins.place(n)
        while len(sizes) <= at:
            sizes.append(0)
        assert offset == sizes[at] and sizes[at] + n <= 100
        sizes[at] += n
        assert bins.open <= 5
    assert sum(sizes) / (100 * len(sizes)) > 0.8
    assert packing.cut(4096, 2048) == [(0, 2048), (2048, 2048)] and packing.cut(4097, 2048) == [(0, 1), (1, 2048), (2049, 2048)] and packing.cut(1, 2048) == [(0, 1)]


def test_ids_are_those_of_the_tokenizers_file():
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.vocabulary_path("byte_bpe_50k.json"))
    r = random.Random(13)
    alphabet = [*"abcXYZ 019'\"\t\n\r.,;!?-_#/\\", "’s", "'ll", "é", "ß", "漢", "字", "🙂", "  ", " ", "​", "́", "٣", "Ⅷ", "<|endoftext|>", " ", "\x00", "\x85"]
    for _ in range(1500):
        text = "".join(r.choice(alphabet) for _ in range(r.randint(0, 60)))
        assert packing.token_ids(text, packing.vocabulary_path()).tolist() == tokenizer.encode(text, add_special_tokens=False).ids + [0]


@pytest.mark.parametrize("text", ["<|endoftext|>", "a <|endoftext|> b<|endoftext|>", " " * 1500 + "x", "x" + " " * 1998 + "y", " " * 400_000 + "x", "\n" * 400_000, "a \n" * 3000])
def test_added_tokens_and_long_white_space(text):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.vocabulary_path("byte_bpe_50k.json"))
    assert packing.token_ids(text, packing.vocabulary_path()).tolist() == tokenizer.encode(text, add_special_tokens=False).ids + [0]
