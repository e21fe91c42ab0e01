"""Each operator against a plain version of its method, and cases that once went wrong."""

import math
import random
import re
import zlib
from collections import Counter, defaultdict
from html.parser import HTMLParser

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tidemine.llm import benchmark_overlap, chosen_path, language_models, line_index, line_rules, neighbour_votes, pairwise_quality, queries, tag_paths, tree_tokenizer, url_rules
from tidemine.llm.common import DOCUMENT_COLUMNS, scratch, stored, table

SENTENCE = "the quick brown fox jumps over the lazy dog and then it rests for a long while in the warm sun of the late day"


@pytest.fixture(scope="module")
def docs(spark, sf):
    return table(spark, sf, "documents")


# --- near duplicates


def test_a_repeated_id_does_not_lose_its_other_text(spark):
    rows = [(2, SENTENCE, "a"), (5, SENTENCE + " too", "b"), (5, "another text that stands alone", "c"), (None, SENTENCE, "d"), (7, None, "e"), (7, None, "f"), (8, "a b", "g"), (8, "a b", "h")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, _gone_id string").withColumn("_gone", F.lit(1)).withColumn("_id", F.lit(2))
    got = chosen_path.one_of_each(df)
    assert got.columns == df.columns
    assert sorted((r.doc_id, r._gone_id if r.doc_id != 8 else "") for r in got.collect()) == [(2, "a"), (5, "c"), (7, "e"), (7, "f"), (8, "")]


def test_without_ids_one_row_of_a_class_stays(spark):
    df = spark.createDataFrame([(None, SENTENCE), (None, SENTENCE + " too"), (None, "alone it stands")], "doc_id bigint, text string")
    got = [r.text for r in chosen_path.one_of_each(df).collect()]
    assert len(got) == 2 and "alone it stands" in got


def test_links_of_a_group_over_many_blocks(spark):
    rnd = random.Random(9)
    base = [f"w{i}" for i in range(60)]
    texts = []
    for k in range(300):  # near copies of one text, in blocks of 16
        copy = list(base)
        copy[rnd.randrange(60)] = f"x{k}"
        texts.append(" ".join(copy))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    rows = chosen_path.near_duplicates(df, bucket_sets=16, block_sets=16).orderBy("doc_id").collect()
    sets = [set(chosen_path.shingles(t).tolist()) for t in texts]
    want = [sum(i != j and len(a & b) >= 0.8 * len(a | b) - 1e-9 for j, b in enumerate(sets)) for i, a in enumerate(sets)]
    assert [r.n_links for r in rows] == want and {r.class_id for r in rows} == {0}


def test_second_samples_become_rows_once(spark, monkeypatch):
    plans = []
    monkeypatch.setattr(chosen_path, "stored", lambda df: (plans.append(df._jdf.queryExecution().optimizedPlan().toString()), stored(df))[1])
    df = spark.createDataFrame([(k, f"{SENTENCE} x{k}") for k in range(40)], "doc_id bigint, text string")
    assert {r.n_links for r in chosen_path.near_duplicates(df, bucket_sets=8).collect()} == {39}
    assert sum(len(re.findall(r"Generate explode\(p2", p)) for p in plans) == 1


# --- lines


def test_keys_that_share_half_of_their_hash_are_both_found(spark):
    rows = [(1, 10, 3, 7), (1, 11, 4, 8), (2, 10, 3, 9), (1, 12, 3, 6)]
    index = line_index.build_index(spark.createDataFrame(rows, "h1 bigint, h2 bigint, n bigint, kept bigint"), 1).collect()[0]
    shard = line_index.Shard(*(bytes(index[c]) for c in line_index._ARRAYS))
    found, kept = shard.probe(np.array([1, 1, 2, 1, 1, 3], np.uint64), np.array([10, 11, 10, 12, 99, 10], np.uint64))
    assert found.tolist() == [True] * 4 + [False] * 2 and kept[:4].tolist() == [7, 8, 9, 6]


def test_an_index_of_any_size_is_probed_in_passes(spark, sf):
    assert line_index._passes([(0, 5), (1, 5), (2, 20), (3, 1)], 10) == [[0, 1], [2], [3]]
    df = table(spark, sf, "documents").withColumn("_row", F.lit(1)).withColumn("_dropped", F.lit("x"))
    whole = line_index.dedup_lines(df, min_docs=2)
    parts = line_index.dedup_lines(df, min_docs=2, shard_keys=20, broadcast_bytes=2_000)
    assert whole.exceptAll(parts).count() == parts.exceptAll(whole).count() == 0 and whole.where("n_dropped > 0").count() > 0


# --- decontamination


@pytest.mark.parametrize("size", [benchmark_overlap.SET_SIZE, 0])
def test_decontamination_against_brute_force(spark, sf, size):
    from test_operators import words13

    items = table(spark, sf, "benchmark").select(F.col("item_id").cast("string").alias("item_id"), "text").unionByName(spark.createDataFrame([("one", "the"), ("two", "of the"), ("none", "")], "item_id string, text string"))
    df = table(spark, sf, "documents")
    wins = defaultdict(set)
    for r in items.collect():
        w = words13(r.text)
        for k in range(max(1, len(w) - 12) if w else 0):
            wins[tuple(w[k : k + 13])].add(r.item_id)
    widths = {len(w) for w in wins}
    got = {r.doc_id: r for r in benchmark_overlap.measure(df, items, set_size=size).collect()}
    for r in df.collect():
        w, hit, of = words13(r.text), set(), set()
        for n in widths:
            for k in range(len(w) - n + 1):
                if (found := wins.get(tuple(w[k : k + n]))) is not None:
                    hit.update(range(k, k + n))
                    of |= found
        g = got[r.doc_id]
        assert (g.n_words, g.n_hit, g.item_ids) == (len(w), len(hit), sorted(of))


def test_decontamination_takes_columns_of_any_name(spark):
    names = ["_id", "_hash", "_spans", "_parts", "_gone", "_bad", "_shift", "_row"]
    df = spark.createDataFrame([(1, SENTENCE, *"abcdefgh"), (None, "short", *"abcdefgh"), (2, None, *"abcdefgh")], "doc_id bigint, text string, " + ", ".join(f"{n} string" for n in names))
    items = spark.createDataFrame([(1, SENTENCE)], "item_id bigint, text string")
    assert sorted(str(r.doc_id) for r in benchmark_overlap.decontaminate(df, items).collect()) == ["2", "None"]
    cut = {r.doc_id: r.text for r in benchmark_overlap.decontaminate(df, items, spans_only=True).collect()}
    assert cut == {1: "", None: "short", 2: None}


# --- HTML


class Plain(HTMLParser):
    """What stands in the article element, block by block."""

    def __init__(self):
        super().__init__()
        self.depth, self.blocks = 0, [[]]

    def handle_starttag(self, tag, attrs):
        self.depth += tag == "article"
        if tag in tag_paths.BLOCKS:
            self.blocks.append([])
        elif tag == "br":
            self.blocks[-1].append(" ")

    def handle_endtag(self, tag):
        self.depth -= tag == "article"
        if tag in tag_paths.BLOCKS:
            self.blocks.append([])

    def handle_data(self, data):
        if self.depth:
            self.blocks[-1].append(data)

    def text(self):
        return "\n".join(x for x in (" ".join("".join(b).split()) for b in self.blocks) if x)


def test_pages_against_an_independent_parse(spark):
    pages = table(spark, "/root/testdata/sf0.01", "pages")
    got = {r.page_id: r for r in tag_paths.extract(pages).collect()}
    for r in pages.collect():
        parse = Plain()
        parse.feed(r.html or "")
        parse.close()
        assert got[r.page_id].text == parse.text() and got[r.page_id].n_chars == len(parse.text())


def test_path_ratios_decide(spark, monkeypatch):
    pages = [r.html for r in table(spark, "/root/testdata/sf0.01", "pages").collect()]
    own = [tag_paths.main_text(p) for p in pages]
    scores = tag_paths.path_scores
    monkeypatch.setattr(tag_paths, "path_scores", lambda nodes: dict.fromkeys(scores(nodes), 1.0))
    assert np.mean([tag_paths.main_text(p) != t for p, t in zip(pages, own, strict=True)]) > 0.9


LONG = "Some long words, that go on and on. " * 12


@pytest.mark.parametrize(
    "page, want",
    [
        (f"<body><h1>Head</h1><p>{LONG}</p><p>Short one.</p><ul><li>a</li><li>b, c.</li></ul><p>{LONG}</p><footer>(c) me.</footer></body>", "Head\nLONG\nShort one.\na\nb, c.\nLONG"),
        (f"<div><div><ul><li><a>Home</a></li><li><a>News</a></li><li><a>Sport</a></li></ul></div><div><h2>Title</h2><p>{LONG}</p><blockquote>Quote me.</blockquote><p>End, soon.</p></div><div><a>x</a> <a>y</a></div></div>", "Title\nLONG\nQuote me.\nEnd, soon."),
        (f"<article><header class='article-header'><h1>T</h1><p>By line</p></header><p>Short art.</p><div class='comments'><p>{LONG}</p><p>{LONG}</p></div></article>", "T\nBy line\nShort art."),
        ("<article><p>x &lt; y <math>z</math></p><figure><figcaption>A caption, too.</figcaption></figure></article>", "x < y z\nA caption, too."),
        (f"<div class='cookie-notice'>{LONG}</div><main><h1>A</h1><p>{LONG}</p></main><aside><p>{LONG}</p></aside>", "A\nLONG"),
        (f"<article><div class='social-sciences'><p>{LONG}</p></div><div class='social-share'>Tweet this, now.</div><div class='related-posts'><a>One, other.</a></div></article>", "LONG"),
        (f"<form>{LONG}<input></form><div class=content><p>{LONG}</p></div>", "LONG"),
        (f"<article><p>{LONG}</p><table><tr><td>1</td><td>2</td></tr></table></article>", "LONG\n1\n2"),
    ],
)
def test_pages_of_many_shapes(page, want):
    assert tag_paths.main_text(page).replace(LONG.strip(), "LONG") == want


# --- language


def plain_kneser_ney(texts, order=4):
    """Interpolated Kneser-Ney over UTF-16 units, by the textbook: probabilities of a unit after a context."""
    counts = [None] * (order + 1)
    top = Counter()
    for t in texts:
        key, _, _ = language_models.grams([t], order)
        for k in key.view(np.uint64).tolist():
            top[tuple((k >> 16 * (order - 1 - i)) & 0xFFFF for i in range(order))] += 1
    counts[order] = top
    for n in range(order - 1, 0, -1):
        counts[n] = Counter(g[1:] for g in counts[n + 1])
    units = {g[-1] for g in top}

    def share(context, unit, size):
        if len(context) + 1 == 1:
            lower = 1 / size
        else:
            lower = share(context[1:], unit, size)
        level = counts[len(context) + 1]
        ones, twos = sum(c == 1 for c in level.values()), sum(c == 2 for c in level.values())
        d = ones / (ones + 2 * twos) if ones and twos else 0.5
        followers = {g[-1]: c for g, c in level.items() if g[:-1] == context}
        total = sum(followers.values())
        return lower if not total else max(followers.get(unit, 0) - d, 0) / total + d * len(followers) / total * lower

    return share, len(units)


def test_character_models_against_the_textbook():
    texts = ["the cat sat on the mat and ate", "a hat, a bat; that 猫 is fat", "Deseret \U00010414\U0001043c\U00010416 letters"]
    key, _, letters = language_models.grams(texts, 4)
    unique, n = np.unique(key, return_counts=True)
    share, size = plain_kneser_ney(texts)
    model = language_models.CharacterModel.fit(unique, n, 4, size)
    asked, _, _ = language_models.grams(["the bat that sat 猫 \U0001043c z"], 4)
    got = model.log_share(asked.view(np.uint64))
    for k, p in zip(asked.view(np.uint64).tolist(), got.tolist(), strict=True):
        g = tuple((k >> 16 * (3 - i)) & 0xFFFF for i in range(4))
        assert p == pytest.approx(math.log(share(g[:-1], g[-1], size)), rel=1e-4)
    assert letters.tolist() == [sum(c.isalpha() for c in t) for t in texts]


def test_letters_beyond_the_basic_plane_keep_apart():
    one, other, emoji = (language_models.grams([c * 6], 4)[0].tolist() for c in ("\U00010430", "\U00020430", "\U0001f600"))
    basic = language_models.grams(["а" * 6], 4)[0].tolist()  # the same low 16 bits
    assert not set(one) & set(other) and not set(one) & set(basic) and not emoji
    assert language_models.grams(["\U00010400"], 4)[0].tolist() == language_models.grams(["\U00010428"], 4)[0].tolist()  # in lower case


# --- toxicity


def test_search_is_exact_and_leaves_blocks_out():
    rnd = random.Random(2)
    examples = neighbour_votes.Examples()
    topics = [[f"{chr(97 + a)}{chr(97 + b // 8)}{chr(97 + b % 8)}" for b in range(60)] for a in range(12)]
    for i in range(3000):
        topic = rnd.choice(topics)
        words = rnd.choices(topic, k=25) + [f"of{topic[0]}"] * 8 + rnd.choices(["a", "an"], k=3) + (["bad"] if i % 11 == 0 else [])
        examples.add(i, Counter(words), int(i % 11 == 0))
    model = neighbour_votes.fit(examples)
    names = list(examples.words)
    texts = {i: " ".join(names[c] for c, k in zip(*examples.counts[examples.ids.index(i)], strict=True) for _ in range(k)) for i in model.ids.tolist()}
    vectors = [dict(zip(*(x.tolist() for x in model.vector(neighbour_votes.words_of(texts[i]))), strict=True)) for i in model.ids.tolist()]
    model.blocks_met = model.blocks_evaluated = 0
    for q in range(0, 3000, 60):
        own = model.vector(neighbour_votes.words_of(texts[int(model.ids[q])]))
        cos = np.array([sum(w * v.get(t, 0) for t, w in zip(*own, strict=True)) for v in vectors])
        near, got = model.nearest(own)
        want = np.sort(cos)[::-1][: neighbour_votes.NEIGHBOURS]
        assert len(got) == neighbour_votes.NEIGHBOURS and np.allclose(got, want, atol=1e-5) and np.allclose(cos[near], got, atol=1e-5)
    assert model.blocks_evaluated < 0.6 * model.blocks_met


def test_scores_of_the_table_are_those_of_all_cosines(spark, sf):
    docs = table(spark, sf, "documents")
    labels = table(spark, sf, "labels").select("doc_id", F.col("toxic").alias("label")).where("label is not null")
    model = neighbour_votes.train(docs, labels)
    got = {r.doc_id: r for r in neighbour_votes.score(docs, model).collect()}
    rows = {r.doc_id: r.text for r in docs.collect()}
    examples = []
    for i, y in zip(model.ids.tolist(), model.labels.tolist(), strict=True):
        examples.append((y, dict(zip(*(x.tolist() for x in model.vector(neighbour_votes.words_of(rows[i]))), strict=True))))
    worded = found = 0
    for i, t in rows.items():
        words = Counter(re.findall(r"[^\W\d_]+", (t or "").lower()))
        weights = defaultdict(float)
        for w, n in words.items():
            for term in {w, *(f"{w[:k]}*" for k in (4, 5, 6) if len(w) > k)} & model.numbers.keys():
                weights[term] += n
        q = {model.numbers[term]: (1 + math.log(n)) * model.weight[model.numbers[term]] for term, n in weights.items()}
        norm = math.sqrt(sum(w * w for w in q.values()))
        worded += bool(words)
        found += bool(q)
        if not q:
            assert got[i].score == model.blank_rate
            continue
        best = sorted(((sum(w * e.get(term, 0) for term, w in q.items()) / norm, y) for y, e in examples), reverse=True)[: neighbour_votes.NEIGHBOURS]
        best = [(c, y) for c, y in best if c > 0]
        vote = (sum(c * y for c, y in best) + neighbour_votes.DOUBT * model.prior) / (sum(c for c, _ in best) + neighbour_votes.DOUBT)
        assert got[i].score == pytest.approx(1 / (1 + math.exp(-(model.slope * vote + model.shift))), abs=2e-3)
    assert found > 0.99 * worded


def test_examples_are_bounded_in_rows_and_characters(spark):
    docs = spark.createDataFrame([(i, "word " * 20) for i in range(50)], "doc_id bigint, text string").withColumn("text", F.concat("text", F.col("doc_id").cast("string"), F.lit(" own"), F.expr("repeat('x', cast(doc_id as int))")))
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("label"))
    assert len(neighbour_votes.train(docs, labels, most=10).labels) == 10
    assert 1 <= len(neighbour_votes.train(docs, labels, most_chars=400).labels) <= 4
    assert len(neighbour_votes.train(docs, labels.where("false")).labels) == 0


# --- URLs


def test_other_letters_do_not_become_tokens(spark):
    rules = [*url_rules.HOST_RULES, *url_rules.SPAM_RULES]
    urls = [f"http://casino{c}.com/" for c in "Kıİſ-"] + ["http://a.com/ads/banner", "http://a.com/x/ADS/banner?y", "http://a.com/click/track/1", "http://online-slots.example.org/", "http://m.online-slotsK.org/", "http://a.com/clicks/track"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")
    for r in url_rules.judge(df, rules, keep=("page_id", "url")).collect():
        subject = "".join(url_rules.parts_of(r.url))
        fit = [x for x in rules if re.search(x.pattern, subject, re.DOTALL)]
        best = max(fit, key=lambda x: (x.rank, x.name), default=None)
        assert (r.rule, r.verdict) == (best.name if best and best.named else None, best.verdict if best else "allow"), r.url


def test_a_rule_of_several_tokens_is_filed_under_the_rarest():
    rule = url_rules.path_rule(("click", "track"))
    index = url_rules.RuleIndex([rule], {"click": 100, "track": 3})
    assert list(index.by_token) == ["track"] and index.best("a.com/click/track") == rule and index.best("a.com/click") is None


# --- quality


def test_the_fit_is_that_of_the_pairs():
    rnd = np.random.default_rng(5)
    x = rnd.normal(size=(400, 5))
    y = (x @ np.array([2.0, -1.0, 0.5, 0.0, 0.0]) + rnd.normal(size=400) > 0.4).astype(int)
    model = pairwise_quality.fit(x, y)
    # plain gradient descent on the same pairs
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    z = (x - x.mean(0)) / (x.std(0) + 1e-6)
    diff = (z[np.random.default_rng(7).choice(good, (len(bad), pairwise_quality.PAIRS_EACH))] - z[bad][:, None, :]).reshape(-1, 5)
    w = np.zeros(5)
    for _ in range(6000):
        w += 0.5 * (diff.T @ (1 / (1 + np.exp(diff @ w))) / len(diff) - pairwise_quality.RIDGE * w)
    assert np.allclose(model.weights, w, atol=1e-3)
    assert (model.score(x) >= pairwise_quality.CUT_SCORE).sum() == len(good)  # the cut leaves out as many as are labelled 0


def test_all_labelled_documents_are_learned_from(spark, monkeypatch):
    n = 20_050
    text = lambda i: f"word{i % 7} " * (1 + i % 13) + ("!! " * (i % 5) if i % 3 else "end.")
    df = spark.range(n).select(F.col("id").alias("doc_id"), F.udf(text)("id").alias("text"))
    labels = spark.range(n).select(F.col("id").alias("doc_id"), (F.col("id") % 3 == 0).cast("int").alias("label"))
    model = pairwise_quality.train(df, labels)
    x, y = np.array([pairwise_quality.features(text(i)) for i in range(n)]), (np.arange(n) % 3 == 0).astype(int)
    assert np.allclose(model.center, x.mean(0), rtol=1e-12, atol=1e-15) and np.allclose(model.scale, x.std(0) + 1e-6)
    raw, bad = model.raw(x), int((y == 0).sum())
    assert np.isclose(model.cut, np.quantile(raw, [bad / n, (bad + 1) / n]).mean(), atol=1e-9)
    # In one group the weights are those of all documents at once.
    monkeypatch.setattr(pairwise_quality, "GROUP_DOCUMENTS", n)
    assert np.allclose(pairwise_quality.train(df, labels).weights, pairwise_quality.fit(x, y).weights, atol=1e-6)


def test_a_group_has_both_labels(spark, monkeypatch):
    monkeypatch.setattr(pairwise_quality, "GROUP_DOCUMENTS", 5)
    df = spark.createDataFrame([(i, "one two three. " * (1 + i % 4) if i == 7 else f"#{i} !! | $" * (1 + i % 6)) for i in range(60)], "doc_id bigint, text string")
    model = pairwise_quality.train(df, df.select("doc_id", (F.col("doc_id") == 7).cast("int").alias("label")))
    scores = {r.doc_id: r.score for r in pairwise_quality.score(df, model).collect()}
    assert scores[7] > max(v for k, v in scores.items() if k != 7)


def test_features_against_a_plain_count():
    text = "Words here, and words there!! Buy | now\nWords here, and words there!! Buy | now\n#1 @home"
    got = dict(zip(pairwise_quality.FEATURES, pairwise_quality.features(text), strict=True))
    words, n = text.split(), len(text)
    triples = list(zip(words, words[1:], words[2:], strict=False))
    assert got["unique_words"] == len(set(words)) / len(words) and got["unique_lines"] == 2 / 3
    assert got["repeated_pairs"] == 1 - len(set(triples)) / len(triples)
    assert got["digits"] == 1 / n and got["bars"] == min(1, 8 * 2 / n) and got["shouts"] == min(1, 4 * 2 / len(words))
    assert got["compression"] == min(1, len(zlib.compress(text.encode(), 1)) / n)


# --- edge cases, with their values

EDGE = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \t\n", "en", "a", 3), (4, "one", "en", "a", 3), (4, "one", "en", "a", 3), (None, "no id has this text", None, None, None),
    (6, "Some words that go on, and on. " * 3000, "en", "b", 93000), (7, "12 34 !!", "en", "b", 8), (8, SENTENCE, "en", "c", 100), (9, SENTENCE, "en", "c", 100),
]


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(EDGE, "doc_id bigint, text string, lang string, source string, n_chars bigint")


def by_id(df):
    out = defaultdict(list)
    for r in df.collect():
        out[r.doc_id].append(r)
    return out


def test_values_of_edge_cases(spark, edge):
    rules = by_id(line_rules.judge(edge))
    assert [rules[i][0].n_words for i in (1, 2, 3, 4, None, 6)] == [0, 0, 0, 1, 5, 21000] and [len(rules[i]) for i in (4, 6)] == [2, 1]
    assert all(rules[i][0].base_failed and not rules[i][0].kept for i in (1, 2, 3, 4))
    assert rules[6][0].n_repeat_words == 21000 and rules[6][0].base_failed
    near = by_id(chosen_path.near_duplicates(edge))
    assert [(near[i][0].class_id, near[i][0].n_links) for i in (1, 2, 3, 4, 9, None)] == [(1, 0), (2, 0), (3, 0), (4, 1), (8, 1), (None, 0)]
    lines = by_id(line_index.dedup_lines(edge, min_docs=2))
    assert [lines[i][0].text for i in (1, 2, 3, 8, 9)] == ["", "", " \t\n", "", SENTENCE] and lines[3][0].n_lines == 2
    lang = by_id(language_models.identify(edge, language_models.train(edge, F.lit(True))))
    assert [lang[i][0].lang_pred for i in (1, 2, 3, 7, 8, 6)] == ["und"] * 4 + ["en"] * 2 and lang[7][0].lang_score == 0
    hits = by_id(benchmark_overlap.measure(edge, spark.createDataFrame([(1, SENTENCE), (2, None)], "item_id bigint, text string")))
    assert [(hits[i][0].n_hit, hits[i][0].contaminated) for i in (1, 2, 4, 8)] == [(0, False)] * 3 + [(25, True)]
    labels = spark.createDataFrame([(8, 1), (6, 0), (None, 1)], "doc_id bigint, label int")
    toxic = by_id(neighbour_votes.score(edge, neighbour_votes.train(edge, labels)))
    assert toxic[8][0].score == toxic[9][0].score > toxic[6][0].score and toxic[1][0].score == toxic[2][0].score == toxic[7][0].score
    good = by_id(pairwise_quality.score(edge, pairwise_quality.train(edge, labels)))
    assert good[8][0].score == good[9][0].score > good[6][0].score and good[1][0].score == good[2][0].score
    pages = tag_paths.extract(spark.createDataFrame([(1, None), (2, ""), (3, "<p>x"), (3, "<p>x")], "page_id bigint, html string")).collect()
    assert sorted((r.page_id, r.text, r.n_chars) for r in pages) == [(1, "", 0), (2, "", 0), (3, "x", 1), (3, "x", 1)]
    urls = url_rules.judge(spark.createDataFrame([(1, None), (2, ""), (3, "http://a.net/")], "page_id bigint, url string"), list(url_rules.HOST_RULES)).orderBy("page_id").collect()
    assert [(r.host, r.path, r.rule, r.verdict) for r in urls] == [("", "", None, "allow")] * 2 + [("a.net", "/", "net/", "block")]


def test_stages_of_the_pipeline_on_edge_cases(spark, edge, sf):
    more = edge.withColumn("_id", F.lit(1)).withColumn("_gone_id", F.lit(2)).withColumn("n_lines", F.lit(3))
    stages = dict(corpus_pipeline.STAGES)
    ids = lambda df: sorted(str(r.doc_id) for r in df.collect())
    kept = stored(stages["language_id"](spark, more, sf))
    assert kept.columns == list(DOCUMENT_COLUMNS) and ids(kept) == ["4", "4", "6", "8", "9", "None"]
    assert {r.lang for r in kept.collect()} == {"en"}
    lines = by_id(stages["line_dedup"](spark, more, sf))
    assert lines[1][0].text == "" and lines[1][0].n_chars == 0 and lines[8][0].text == SENTENCE and sum(map(len, lines.values())) == len(EDGE)
    assert ids(stages["near_duplicates"](spark, more, sf)) == ["1", "2", "3", "4", "6", "7", "8", "None"]
    assert len(ids(stages["decontamination"](spark, more, sf))) == len(EDGE)
    last = by_id(stages["bpe"](spark, more, sf))
    assert last[1][0].n_tokens == last[2][0].n_tokens == 0 and last[8][0].ids_sha256 == last[9][0].ids_sha256
    empty = more.where("false")
    assert [stage(spark, empty, sf).count() for _, stage in corpus_pipeline.STAGES] == [0] * 5


def test_scratch_needs_a_shared_folder_on_a_cluster(spark, monkeypatch):
    class Conf:
        get = staticmethod(lambda key, default=None: default)

    class Cluster:
        conf = Conf()
        sparkContext = type("C", (), {"master": "spark://host:7077"})()

    with pytest.raises(ValueError, match="checkpoint"):
        scratch(Cluster())


def test_queries_are_those_of_the_operators():
    assert [int(re.match(r"op(\d+)_", q).group(1)) for q in queries.queries() if q != "pipeline"] == list(range(1, 11))
    assert tree_tokenizer.AGREEING >= 1


def test_a_set_meets_each_of_its_buckets_once(spark):
    """The large buckets' join has a row for each first sample, whatever a set sampled next."""
    from tidemine.llm import chosen_path

    docs = spark.createDataFrame([(i, i, " ".join(f"w{k + (i if k == 7 else 0)}" for k in range(120))) for i in range(30)] + [(30, 30, None)], "id bigint, text_hash bigint, text string")
    rows = chosen_path._signatures(docs, 5, 0.8, 11).collect()
    met = [[p["p1"] for p in r["paths"]] for r in rows]
    assert all(len(m) == len(set(m)) for m in met) and sum(map(len, met)) > 100
    assert sum(len(p["p2"]) for r in rows for p in r["paths"]) > sum(map(len, met))  # nothing of the second samples is lost
    assert all(p["p2"] and len(p["p2"]) == len(set(p["p2"])) for r in rows for p in r["paths"] if p["p2"]) and not rows[30]["paths"]
