"""Edge cases and brute force for the operators on documents and pages."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tidemine.llm import benchmark_overlap, chosen_path, language_models, line_index, line_rules, neighbour_votes, pairwise_quality, queries, tag_paths, tree_tokenizer, url_rules
from tidemine.llm.common import id_bucket, table

_tokenizer_assets = pytest.importorskip("tidemine._tokenizer_assets")
PATH = _tokenizer_assets.path("word_bpe_49k.json")
SCHEMA = "doc_id bigint, text string, kept string, n_words bigint, n_lines string, class_id string, score string, lang string"
LONG = "Some words that go on. " * 5_000
TEXTS = [None, "", " \t\n", "one", "Une ligne assez longue pour compter.\nx", LONG, "a|b|c|d\nHome | About | News", "0 1 2 3", "日本語のテキスト", "same text here for ties and ties"]


@pytest.fixture(scope="module")
def edge(spark):
    """Nulls in every column, empty and very long texts, repeated rows, and columns whose names clash with results."""
    rows = [(i, t, "x", 1, "y", "z", "s", "en") for i, t in enumerate(TEXTS)] + [(3, "one", None, None, None, None, None, None), (None, "no id", None, None, None, None, None, None), (9, TEXTS[9], "x", 1, "y", "z", "s", "en")]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return table(spark, sf, "documents")


def words13(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))


def test_every_operator_takes_edge_cases_and_empty_tables(spark, edge):
    empty = edge.where("false")
    items = spark.createDataFrame([(1, "one two"), (2, None), (3, "")], "item_id bigint, text string")
    models = language_models.train(edge, F.lit(True))
    labels = spark.createDataFrame([(3, 1), (4, 0), (None, 1)], "doc_id bigint, label int")
    for df, n in ((edge, edge.count()), (empty, 0)):
        assert line_rules.judge(df).count() == n
        assert tree_tokenizer.encode_documents(df, PATH).count() == n
        assert chosen_path.near_duplicates(df).count() == n
        assert language_models.identify(df, models).count() == n
        assert line_index.dedup_lines(df).count() == n
        assert benchmark_overlap.measure(df, items).count() == n
        assert benchmark_overlap.measure(df, items.where("false")).where("contaminated").count() == 0
        assert neighbour_votes.score(df, neighbour_votes.train(df, labels)).count() == n
        assert pairwise_quality.score(df, pairwise_quality.train(df, labels)).count() == n
        pages = df.select(F.col("doc_id").alias("page_id"), F.col("text").alias("html"), F.col("text").alias("url"), "kept")
        assert tag_paths.extract(pages).count() == n
        assert url_rules.judge(pages, list(url_rules.HOST_RULES)).count() == n
    assert language_models.train(empty, F.lit(True)).langs == []
    assert language_models.identify(edge, language_models.train(empty, F.lit(True))).where("lang_pred <> 'und'").count() == 0


def test_encoding_is_that_of_the_library():
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(PATH)
    rnd = random.Random(3)
    own = tree_tokenizer.TreeTokenizer(PATH, 32)
    alphabets = ["ab'sdtrevm", "abcdefgh", "éÉJ̌́aÅÅ", "x", "12 ab\t\x1c　.,!", "🤗a日本'll", "the and ing"]
    texts = ["".join(rnd.choice(rnd.choice(alphabets)) for _ in range(rnd.choice([5, 40, 400, 3000]))) for _ in range(150)]
    texts += ["".join(rnd.choice(a) for _ in range(2000)) for a in alphabets] + ["a<|endoftext|>b" * 30, "", None]
    for t, (n, ids, decoded) in zip(texts, own.encode_texts(texts), strict=True):
        want = library.encode(t or "", add_special_tokens=False).ids
        assert (n, ids) == (len(want), " ".join(map(str, want)))
        assert decoded == library.decode(want, skip_special_tokens=False)


def brute_links(texts, similarity=0.8):
    sets = [set(chosen_path.shingles(t).tolist()) for t in texts]
    return [sum(i != j and bool(a) and len(a & b) >= similarity * len(a | b) - 1e-9 for j, b in enumerate(sets)) for i, a in enumerate(sets)]


def test_near_duplicates_against_brute_force(spark):
    rnd = random.Random(4)
    vocabulary = [f"w{i}" for i in range(400)]
    texts = [None, "", "one two", "one two"]
    shared = " ".join(rnd.choices(vocabulary, k=60))
    for _ in range(12):
        base = rnd.choices(vocabulary, k=rnd.choice([8, 40, 150]))
        for _ in range(rnd.choice([1, 2, 12, 40])):
            copy = list(base)
            for _ in range(rnd.randint(0, 3)):
                copy[rnd.randrange(len(copy))] = rnd.choice(vocabulary)
            texts.append(" ".join(copy))
    texts += [f"{shared} {' '.join(rnd.choices(vocabulary, k=80))}" for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    for options in ({}, {"bucket_sets": 8, "block_sets": 8}):  # the second splits buckets and components
        rows = sorted(chosen_path.near_duplicates(df, **options).collect(), key=lambda r: r.doc_id)
        got, want = sum(r.n_links for r in rows), sum(brute_links(texts))
        assert [r.doc_id for r in rows] == list(range(len(texts)))
        assert got <= want and got >= 0.98 * want
        if not options:
            assert got == want
    assert {r.class_id for r in rows[:4]} == {0, 1, 2}


def test_near_duplicates_of_the_table(docs):
    pdf = docs.select("doc_id", "text").toPandas().sort_values("doc_id")
    rows = chosen_path.near_duplicates(docs).toPandas().sort_values("doc_id")
    assert rows["n_links"].tolist() == brute_links(pdf["text"].tolist())


def test_runs_follow_from_the_recall():
    assert chosen_path.runs_for(0.5, 0.8) == 1
    assert chosen_path.runs_for(0.9999, 0.8) == 9


def test_pairs_in_split_buckets_meet_with_the_recall(spark):
    assert chosen_path.runs_for(0.9999, 0.8, shared=0.8, samples=2) == 15
    rnd = random.Random(5)
    texts = []
    for _ in range(6000):  # 40 of 50 shingles: a similarity of just 0.8
        whole = [f"w{rnd.randrange(10**9)}" for _ in range(54)]
        texts += [" ".join(whole), " ".join(whole[:44])]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    # every bucket of more than one set is split
    missed = chosen_path.near_duplicates(df, bucket_sets=1).where("n_links = 0").count() // 2
    assert missed <= 3  # 0.6 are to be expected


def brute_lines(rows, least=20, docs=3):
    def key(line):
        return line.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})

    count, keeper = Counter(), {}
    for i, t in rows:
        for k in {key(x) for x in (t or "").split("\n")}:
            if len(k) >= least:
                count[k] += 1
                keeper[k] = max(keeper.get(k, i), i)
    return {i: "\n".join(x for x in (t or "").split("\n") if count[key(x)] < docs or keeper[key(x)] == i) for i, t in rows}


@pytest.mark.parametrize("room", [line_index.BROADCAST_BYTES, 0])
def test_line_dedup_against_brute_force(spark, docs, room):
    rows = [(r.doc_id, r.text) for r in docs.collect()] + [(10_000 + i, f"  A line that many documents HAVE {i % 2}\t\nown line number {i}\n  a line that many documents have {i % 2}") for i in range(9)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r.doc_id: r.text for r in line_index.dedup_lines(df, broadcast_bytes=room, shard_keys=50).collect()}
    assert got == brute_lines(rows)


def test_perfect_hash_is_minimal_and_perfect():
    keys = np.unique(np.random.default_rng(1).integers(0, 2**63, 20_000).astype(np.uint64))
    h = line_index.PerfectHash.build(keys)
    assert sorted(h.slots(keys).tolist()) == list(range(len(keys)))
    assert line_index.PerfectHash.build(np.zeros(0, np.uint64)).slots(keys).max() == -1


def test_decontamination_finds_planted_passages(spark):
    item = " ".join(f"b{i}" for i in range(30))
    texts = [item, f"x y {' '.join(item.split()[5:18])} " + "z " * 400, " ".join(item.split()[:12]), "nothing here at all", "Short, ITEM; then"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    items = spark.createDataFrame([(1, item), (2, "short item"), (3, None), (1, item)], "item_id bigint, text string")
    for size in (200_000, 0):  # the second joins instead
        rows = {r.doc_id: r for r in benchmark_overlap.measure(df, items, set_size=size).collect()}
        assert [rows[i].n_hit for i in range(5)] == [30, 13, 0, 0, 2]
        assert [rows[i].contaminated for i in range(5)] == [True, False, False, False, True]
        assert rows[4].item_ids == ["2"]
    assert {r.doc_id for r in benchmark_overlap.decontaminate(df, items).collect()} == {1, 2, 3}
    cut = {r.doc_id: r.text for r in benchmark_overlap.decontaminate(df, items, spans_only=True).collect()}
    assert "b7" not in cut[1] and cut[1].startswith("x y ") and cut[3] == texts[3]


def test_line_rules(spark):
    one = "The quick brown fox jumps over the lazy dog near the river bank today."
    rows = {r.doc_id: r for r in line_rules.judge(spark.createDataFrame([(1, one), (2, f"{one}\nHome | About | News\nCopyright (c) us."), (3, "Home | News | Shop | Cart | Help | Info | Jobs | Blog | Tips | Maps")], "doc_id bigint, text string")).collect()}
    assert rows[1].kept and rows[1].n_lines_removed == 0
    assert rows[2].kept and rows[2].cleaned == one
    assert not rows[3].kept and not rows[3].base_failed


def test_tag_paths():
    page = "<html><head><title>T</title></head><body><header>Site</header><nav><a>Home</a></nav><div class='ad'>Buy, now.</div><article><h1>Head &amp; tail</h1><p>First  part,\nof it.<p>Second<br>line.</p><div class='comments'>Nice!</div></article><footer>End.</footer></body></html>"
    assert tag_paths.main_text(page) == "Head & tail\nFirst part, of it.\nSecond line."
    assert tag_paths.main_text(None) == tag_paths.main_text("") == tag_paths.main_text("<div") == ""
    assert tag_paths.main_text("<p>one") == "one"
    assert tag_paths.main_text("<script>var a='</p>';</script><p>x</p>") == "x"
    divs = "<body><div id='menu'>A | B</div><div class='post'><p>Long enough text, with marks. And more.</p><p>Short.</p></div><div class='sidebar'>s</div></body>"
    assert tag_paths.main_text(divs) == "Long enough text, with marks. And more.\nShort."


def test_article_holds_all_content():
    long, short = "Some long words, that go on and on. " * 17, "The other part, it ends. " * 4
    page = f"<div><h1>Head line.</h1><section><p>{long}</p></section><section><p>{short}</p></section></div>"
    assert tag_paths.main_text(page) == f"Head line.\n{long.strip()}\n{short.strip()}"
    assert tag_paths.main_text("<article><p>One line, of text.</p><figure><figcaption>A caption, too.</figcaption></figure></article>") == "One line, of text.\nA caption, too."


def test_url_rules_are_the_same_without_the_index(spark, sf):
    rules = [*url_rules.HOST_RULES, *url_rules.SPAM_RULES, url_rules.host_rule("therti.example.org", "/en/3", "block")]
    rows = url_rules.judge(table(spark, sf, "pages"), rules, keep=("page_id", "url")).collect()
    for r in rows:
        subject = "".join(url_rules.parts_of(r.url))
        fit = [x for x in rules if re.search(x.pattern, subject, re.DOTALL)]
        best = max(fit, key=lambda x: (x.rank, x.name), default=None)
        assert (r.rule, r.verdict) == (best.name if best and best.named else None, best.verdict if best else "allow")
    assert url_rules.parts_of("HTTP://Foo.NET?x") == ("foo.net", "")
    assert url_rules.parts_of("no scheme") == url_rules.parts_of(None) == ("", "")


def test_character_model_sums_to_one():
    text = ["abracadabra cad", "banana bandana"]
    key, _, _ = language_models.grams(text, 4)
    k, n = np.unique(key, return_counts=True)
    letters = sorted({int(x) & 0xFFFF for x in k})
    model = language_models.CharacterModel.fit(k, n, 4, len(letters))
    for context in (key[:6] >> 16, np.array([0x0041_0042_0043])):
        for c in np.unique(context):
            whole = np.array([(int(c) << 16) | x for x in letters], np.uint64)
            assert np.exp(model.log_share(whole)).sum() == pytest.approx(1, abs=1e-4)


def test_language_on_held_out_documents(docs):
    models = language_models.train(docs, id_bucket("doc_id", 4) != 2)
    rows = language_models.identify(docs, models, keep=("doc_id", "lang")).where(id_bucket("doc_id", 4) == 2).collect()
    assert np.mean([r.lang == r.lang_pred for r in rows]) > 0.95
    assert not any(r.lang_rejected for r in rows)


def test_language_models_keep_every_gram(spark):
    # over four million kinds of gram, and a language that has but a few, once each
    rnd = np.random.default_rng(6)
    many = ["".join(map(chr, rnd.integers(0x4E00, 0x9F00, 100_000))) for _ in range(44)]
    df = spark.createDataFrame([(i, t, "zh") for i, t in enumerate(many)] + [(99, "abcdefghij", "xx")], "doc_id bigint, text string, lang string")
    models = language_models.train(df, F.lit(True))
    assert models.langs == ["xx", "zh"]
    assert [len(m.tables[-1][0]) for m in models.models][0] == 11 and len(models.models[1].tables[-1][0]) > 4_300_000
    assert models.predict(["cdefgh"])[0] == ["xx"]


def test_classifiers_on_held_out_documents(spark):
    d = "/root/testdata/sf0.1"
    labels = table(spark, d, "labels")
    good = queries.op10_quality_classifier(spark, d).where("held_out").join(labels, "doc_id").collect()
    assert np.mean([r.predicted == r.quality for r in good]) > 0.97
    toxic = queries.op6_toxicity(spark, d).where("held_out").join(labels, "doc_id").collect()
    caught = [r.predicted for r in toxic if r.toxic == 1]
    assert np.mean(caught) > 0.7 and np.mean([r.predicted for r in toxic if r.toxic == 0]) < 0.02


def test_pipeline_against_brute_force(spark, sf, docs):
    import corpus_pipeline
    from tokenizers import Tokenizer

    got = {r.doc_id: r for r in corpus_pipeline.run(spark, sf).collect()}
    rows = [(r.doc_id, r.text) for r in docs.collect() if any(c.isalpha() for c in r.text or "")]
    text = brute_lines(rows)
    ids = sorted(text)
    sets = [set(chosen_path.shingles(text[i]).tolist()) for i in ids]
    root = list(range(len(ids)))
    for a in range(len(ids)):
        for b in range(a):
            if sets[a] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]) - 1e-9:
                x, y = root[a], root[b]
                root = [min(x, y) if r in (x, y) else r for r in root]
    left = [ids[a] for a in range(len(ids)) if root[a] == a]
    items = {tuple(w[k : k + 13]) for r in table(spark, sf, "benchmark").collect() for w in [words13(r.text)] if w for k in range(max(1, len(w) - 12))}
    library, want = Tokenizer.from_file(PATH), {}
    for i in left:
        w = words13(text[i])
        hit = {p for n in {len(x) for x in items} for k in range(len(w) - n + 1) if tuple(w[k : k + n]) in items for p in range(k, k + n)}
        if not hit or 20 * len(hit) < len(w):
            want[i] = library.encode(text[i], add_special_tokens=False).ids
    assert set(got) == set(want)
    for i, w in want.items():
        assert (got[i].n_tokens, got[i].ids_sha256) == (len(w), hashlib.sha256(" ".join(map(str, w)).encode()).hexdigest())
