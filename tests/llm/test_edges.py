"""Pages, links and texts that the operators' own writers did not make, and brute-force versions of operators without SQL."""

import random
import re
import tracemalloc
import zlib
from collections import Counter

import duckdb
import numpy as np
import pandas as pd
import pyarrow as pa
import pytest

from keytree.llm import arrays, audio, fair_mix, html_crf, langid, lm_diff, merkle, queries, sstable, unigram, url_rules
from keytree.llm.components import connected_components

_tokenizer_assets = pytest.importorskip("keytree._tokenizer_assets")

BODY = "Body text of the article that goes on for a while, with a comma. And a second sentence."
#: name: (html, main text), written by hand
PAGES = {
    "bare article": (f"<article><p>{BODY}</p></article>", BODY),
    "two paragraphs": ("<p>First paragraph here.</p><p>Second one is here too.</p>", "First paragraph here. Second one is here too."),
    "no markup": ("Just some text without any markup.", "Just some text without any markup."),
    "german comments": (f'<html><body><main><h1>Titel</h1><p>{BODY}</p></main><div class="kommentare"><p>Toller Artikel, danke!</p><p>Finde ich auch.</p></div></body></html>', f"Titel {BODY}"),
    "reply box": (f'<body><article><h1>Title</h1><p>{BODY}</p></article><section id="respond"><h3>Leave a reply</h3><p>I disagree with this strongly.</p></section></body>', f"Title {BODY}"),
    "right column": (f'<body><article><h1>Title</h1><p>{BODY}</p><p>{BODY}</p></article><div class="rechts"><p>Mehr zum Thema lesen Sie hier.</p></div></body>', f"Title {BODY} {BODY}"),
    "imprint": (f'<body><article><p>{BODY}</p></article><div id="impressum"><p>Verantwortlich: Max Muster, Musterstr. 1, 12345 Berlin</p></div></body>', BODY),
    "sections": (f'<body><header><a href="/">Site</a></header><main><section><h2>Intro</h2><p>{BODY}</p></section><section><h2>More</h2><p>{BODY}</p></section></main><footer>© 2024 Me</footer></body>', f"Intro {BODY} More {BODY}"),
    "only divisions": (f'<body><div id="top"><a href="/">Home</a> <a href="/a">About</a></div><div id="content"><h1>Big News Today</h1><div>{BODY}</div><div>{BODY}</div></div><div id="sidebar"><h4>Links</h4><ul><li><a href=x>one</a></li><li><a href=y>two</a></li></ul></div><div id="footer">Copyright 2020. All rights reserved.</div></body>', f"Big News Today {BODY} {BODY}"),
    "comments inside": (f'<body><nav><a href="/">Home</a></nav><article><h1>Title</h1><p>{BODY}</p><div class="comments"><div class="comment"><p>Nice post!</p></div></div></article><aside><h3>Related</h3><ul><li><a href=z>zzz</a></li></ul></aside></body>', f"Title {BODY}"),
    "notice": (f'<body><div class="cookie-banner"><p>We use cookies to improve your experience.</p><button>OK</button></div><article><p>{BODY}</p><p>Short end.</p></article></body>', f"{BODY} Short end."),
    "dialog": (f'<body><div class="gdpr" role="dialog">We value your privacy. Accept all cookies.</div><main><p>{BODY}</p><ul><li>alpha</li><li>beta gamma</li></ul></main></body>', f"{BODY} alpha beta gamma"),
    "closed drawing": (f'<body><article><svg width="1"/><p>{BODY}</p></article></body>', BODY),
    "open frame": (f"<body><article><iframe src=x><p>{BODY}</p></article></body>", BODY),
    "form": (f"<body><article><p>{BODY}</p></article><form><label>Name</label><input><p>Enter your name to subscribe.</p></form></body>", BODY),
    "article's header": (f"<body><header>My Site</header><article><header><h1>Title here</h1></header><p>{BODY}</p></article></body>", f"Title here {BODY}"),
    "menu alone": ('<nav><ul><li><a href="/">Home</a></li><li><a href="/b">Blog</a></li></ul></nav>', ""),
    "references": ("<article><p>A &amp; B &lt;tag&gt; caf&eacute;\n  x</p></article>", "A & B <tag> café x"),
    "layout table": (f'<body><div class="header">Site name</div><table><tr><td><p>{BODY}</p><p>{BODY}</p></td></tr></table><div class="footer">Contact us</div></body>', f"{BODY} {BODY}"),
    "spanish": (f'<body><div class="contenido"><h1>Título</h1><p>{BODY}</p></div><div class="comentarios"><p>Muy bueno.</p></div><div class="publicidad">Compre ahora</div></body>', f"Título {BODY}"),
}


# --- 1 ---


@pytest.mark.parametrize("name", PAGES)
def test_main_text_of_pages_written_by_hand(name):
    page, want = PAGES[name]
    assert html_crf.default_field().main_text(page)[0] == want


def test_a_very_long_page_is_read_whole():
    page = "<nav><a href=/>Home</a></nav><article>" + f"<p>{BODY}</p>" * 5000 + "</article>"
    assert html_crf.default_field().main_text(page)[0] == " ".join([BODY] * 5000)


# --- 2 ---

LINK = '<link rel="canonical" href="{}">'
LINKED = [
    (1, "http://bad.net/page", ""),
    (2, "http://a.info/1", "<!-- " + LINK.format("http://bad.net/page") + " -->"),
    (3, "http://a.info/2", "<script>x='" + LINK.format("http://bad.net/page") + "'</script>"),
    (4, "http://a.info/x/y?q=1", LINK.format("../z")),
    (5, "http://a.info/z", LINK.format("http://BAD.net/page")),
    (6, "http://a.info/x/w", LINK.format("y?q=1")),
    (7, "http://a.info/x/", LINK.format("./w#part")),
    (8, "http://b.info", LINK.format("deep/../deep/./one")),
    (9, "http://b.info/deep/one", '<meta http-equiv="refresh" content="0; url=/../../gone/..">'),
    (10, "http://b.info/", '<link data-href="http://x.org/fr/" rel="canonical" href="//bad.net/page">'),
    (11, "http://c.info/", LINK.format("mailto:x@bad.net")),
    (12, "http://c.info/p", LINK.format("?page=2")),
    (13, "http://C.info/p?page=2", LINK.format("http://x.org/fr/")),
    (14, None, LINK.format("http://bad.net/page")),
    (15, "nothing here", LINK.format("http://bad.net/page")),
    (16, "http://d.info/" + "a" * 100_000, LINK.format("http://bad.net/page")),
]
JUDGED = {1: "block", 2: "allow", 3: "allow", 4: "block", 5: "block", 6: "block", 7: "block", 8: "block", 9: "block", 10: "block", 11: "allow", 12: "allow", 13: "allow", 14: "allow", 15: "allow", 16: "block"}


def test_declared_links_agree_with_sql(spark):
    rows = [(*r, 1, "x") for r in [*LINKED, LINKED[3]]]
    table = spark.createDataFrame(rows, "page_id long, url string, html string, size int, host string")
    got = url_rules.judge(table).toPandas()
    assert {r.page_id: r.verdict for r in got.itertuples()} == JUDGED and len(got) == len(rows)
    assert dict(zip(got.page_id, got.via))[12] == "alias"
    pages = pd.DataFrame([r[:3] for r in rows], columns=["page_id", "url", "html"])  # noqa: F841
    with duckdb.connect() as db:
        db.register("pages", pages)
        want = db.execute(queries.ORACLE_SQL["op2_url_verdicts"]).df()
    key = lambda df: sorted((r.page_id, r.host, r.path, r.rule if isinstance(r.rule, str) else None, r.verdict, r.via) for r in df.itertuples())
    assert key(got) == key(want)
    assert url_rules.judge(table.where("false")).count() == 0


def test_components_around_hubs(spark, monkeypatch):
    monkeypatch.setattr("keytree.llm.components.LEAST_HUB", 3)
    monkeypatch.setattr("keytree.llm.components.HUBS", 8)
    edges = [(0, i) for i in range(1, 60)] + [(500, i) for i in range(400, 450)] + [(59, 400)] + [(i, i + 1) for i in range(600, 630)]
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {**{i: 0 for i in [*range(60), *range(400, 450), 500]}, **{i: 600 for i in range(600, 631)}}


# --- 4 ---


def test_added_tokens_equal_the_untouched_library(spark):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own = Tokenizer.from_file(path)
    texts = ["a <|endoftext|> b", "end<|endoftext|>of", "<|endoftext|>", "<|endoftext", "plain", None, "plain"]
    ids = [1, 2, 3, 4, 5, None, 5]
    table = spark.createDataFrame(list(zip(ids, texts)), "doc_id long, text string")
    got = sstable.read_shards(sstable.write_shards(table, sstable.new_folder(spark), path)).collect()
    want = Counter((i, tuple([*own.encode(t or "", add_special_tokens=False).ids, 0])) for i, t in zip(ids, texts))
    assert Counter((r["doc_id"], tuple(np.frombuffer(r["ids"], "<u4").tolist())) for r in got) == want
    starts = sorted((r["start"], r["n_tokens"]) for r in got)
    assert [s for s, _ in starts] == [sum(n for _, n in starts[:k]) for k in range(len(starts))]


def test_ids_beyond_the_width_are_an_error(tmp_path):
    with (tmp_path / "x.sst").open("wb") as f, pytest.raises(ValueError, match="70000"):
        sstable.ShardWriter(f, 2).add(sstable.key_bytes(1), np.array([1, 70_000]))
    assert sstable.id_width(_tokenizer_assets.path("byte_bpe_50k.json")) == 2


# --- 5 ---


def test_log_mel_against_the_defining_sums():
    rng = np.random.default_rng(1)
    x = rng.normal(size=700).astype(np.float32)
    got = audio.log_mel(x, 8000)
    hann = 0.5 - 0.5 * np.cos(2 * np.pi * np.arange(audio.FRAME) / (audio.FRAME - 1))
    padded = np.concatenate([x, np.zeros(audio.FRAME * 2)])
    for k in range(len(got)):
        frame = padded[k * audio.HOP : k * audio.HOP + audio.FRAME] * hann
        power = [abs(sum(frame * np.exp(-2j * np.pi * b * np.arange(audio.FRAME) / audio.FRAME))) ** 2 for b in range(audio.FRAME // 2 + 1)]
        bank = audio.mel_filters(8000, audio.FRAME, audio.MELS)
        assert np.allclose(got[k], np.log(np.array(power) @ bank + 1e-8), atol=1e-2)
    centres = audio.mel_filters(8000, audio.FRAME, audio.MELS).argmax(0)
    assert (np.diff(centres) >= 0).all() and centres[0] >= 0


# --- 6 ---


def test_long_unbroken_words_score_like_short_ones():
    v = unigram.Vocabulary.load(_tokenizer_assets.path("piece_bpe_32k.model"))
    rng = random.Random(3)
    score = lambda ids, w: sum(float(v.score[i]) if v.normal[i] else 0.0 for i in ids)
    for _ in range(40):
        word = "".join(rng.choice("▁the quick été漢字🙂xyz".replace(" ", "")) for _ in range(rng.randint(1, 300))).encode()
        a, _, _ = v._viterbi([word], np.array([len(word)]))
        b = v._long(word)
        assert np.isclose(score(a, word), score(b, word), rtol=1e-5) and b"".join(v.spelling[v.spelling_at[i] : v.spelling_at[i + 1]].tobytes() for i in b) == word.replace("▁".encode(), b" ")
    long = ("abcdefghij" * 40_000).encode()
    ids, at = v.segment([b"short", long, b"x"])
    assert b"".join(v.spelling[v.spelling_at[i] : v.spelling_at[i + 1]].tobytes() for i in ids[at[1] : at[2]]) == long


def test_pieces_of_an_empty_table(spark):
    assert unigram.encode(spark.createDataFrame([], "doc_id long, text string, ids int"), _tokenizer_assets.path("piece_bpe_32k.model")).count() == 0


# --- 7 ---


def test_posteriors_against_naive_bayes_by_hand(spark):
    rng = random.Random(8)
    rows = [(i, " ".join("".join(rng.choices("abcé" if i % 3 else "cdef", k=rng.randint(1, 5))) for _ in range(rng.randint(1, 12))), "xyz"[i % 3]) for i in range(60)]
    rows += [rows[0], (None, "abc", "x"), (90, "abc " * 3000, None), (91, "ab", None)]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string").selectExpr("*", "1 as score", "'z' as lang_pred")
    buckets = 1 << 16

    def grams(text):
        out = Counter()
        for w in text.split():
            index = np.array([0])
            _, b = langid._word_grams(arrays.Words(*arrays.text_bytes(pa.array([w]))), index, buckets)
            out.update(b.tolist())
        return out

    count, docs = {k: Counter() for k in "xyz"}, Counter()
    for _, t, lang in rows:
        if lang:
            count[lang].update(grams(t))
            docs[lang] += 1
    model = langid.Model.train(table)
    got = model.predict(table.drop("score", "lang_pred"), "text", ["doc_id", "text"]).collect()
    assert len(got) == len(rows)
    for r in got:
        own = grams(r["text"])
        log = np.array([np.log((docs[k] + 1) / (docs.total() + 3)) + sum(n * np.log((count[k][b] + 0.5) / (count[k].total() + 0.5 * buckets)) for b, n in own.items()) for k in "xyz"])
        p = np.exp(log - log.max()) / np.exp(log - log.max()).sum()
        assert r["lang_pred"] == "xyz"[int(log.argmax())] and r["score"] == pytest.approx(p.max(), abs=1e-3)
    assert model.predict(table.where("false"), "text", ["doc_id"]).count() == 0


def test_many_labels_fold_buckets(spark, monkeypatch):
    monkeypatch.setattr(langid, "MAX_CELLS", 1 << 10)
    rows = [("".join(chr(97 + (i + j) % 26) for j in range(6)) * 3, f"l{i}") for i in range(20)] * 2
    model = langid.Model.train(spark.createDataFrame(rows, "text string, lang string"))
    assert model.weight.shape == (32, 20)


def _language_passes(spark, monkeypatch):
    """A model of two languages, what its training counts with and what it predicts with, as functions of batches in this process."""
    table = spark.createDataFrame([(1, "aa ab", "x"), (2, "bb ba", "y")], "doc_id long, text string, lang string")
    caught, of = [], type(table).mapInArrow
    monkeypatch.setattr(type(table), "mapInArrow", lambda self, f, *a: (caught.append((self.columns, f)), of(self, f, *a))[1])
    model = langid.Model.train(table)
    model.predict(table, "text", ["doc_id", "text"])

    def run(k, texts):
        columns, f = caught[k]
        own = {"doc_id": pa.array(range(len(texts))), "lang": pa.array(["xy"[i % 2] for i in range(len(texts))])}
        return list(f(iter([pa.RecordBatch.from_arrays([own.get(c, pa.array(texts)) for c in columns], columns)])))

    return run


def test_language_passes_hold_little_beside_a_large_batch(spark, monkeypatch):
    run = _language_passes(spark, monkeypatch)
    rng = random.Random(31)
    texts = [" ".join(f"{rng.getrandbits(24):06x}" for _ in range(300)) for _ in range(6000)]  # 12.6 MB, nearly every word another
    for k in range(2):
        tracemalloc.start()
        run(k, texts)
        peak = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert peak < 150e6


def test_language_passes_do_not_depend_on_where_text_is_parted(spark, monkeypatch):
    run = _language_passes(spark, monkeypatch)
    rng = random.Random(32)
    texts = [None, "", "12", "é", "a" * 5000] + [" ".join("".join(rng.choices("abé", k=rng.randint(1, 9))) for _ in range(rng.randint(0, 80))) for _ in range(200)]
    whole = [run(k, texts) for k in range(2)]
    for name, n in (("TEXT_AT_ONCE", 700), ("WORDS_AT_ONCE", 60), ("LABELS_AT_ONCE", 1)):
        monkeypatch.setattr(langid, name, n)
    counts, told = (pa.Table.from_batches(run(k, texts)).to_pandas() for k in range(2))
    assert counts.equals(pa.Table.from_batches(whole[0]).to_pandas())
    before = pa.Table.from_batches(whole[1]).to_pandas()
    assert told.drop(columns="score").equals(before.drop(columns="score")) and np.allclose(told["score"], before["score"], atol=1e-9)


# --- 8 ---


def test_neighbours_and_likeness_by_hand(spark):
    texts = ["one two three\nfour five\n\nsix", "one two three\nfour five\n\nseven", None, "", "x y", "x y", "long word here " * 200, "q"]
    ids = [9, 8, 7, 6, None, None, 5, None]
    got = merkle.edited_fingerprints(spark.createDataFrame(list(zip(ids, texts)), "doc_id long, text string").selectExpr("*", "1 as r", "2 as x", "3 as carry")).collect()
    assert len(got) == len(ids)
    by = {r["doc_id"]: r for r in got if r["doc_id"] is not None}

    def leaves(text):  # what the tree keeps, read back: words of paragraphs by node, else of chunks
        return merkle.parse(merkle.serialise(merkle.trees(pa.array([text]))[0]))[1]

    def shared(a, b):
        """Words that stand in equal sections, else paragraphs, else chunks, each counted once on either side."""
        if a == b:
            return 1.0
        left, right = leaves(a), leaves(b)
        total = sum(n for t in (left, right) for _, s in t for _, c in s for _, n in c)
        common = 0
        for s in list(left):
            match = next((t for t in right if t[0] == s[0]), None)
            if match:
                left.remove(s), right.remove(match)
                common += sum(n for _, c in s[1] for _, n in c)
        left, right = [p for _, s in left for p in s], [p for _, s in right for p in s]
        for p in list(left):
            match = next((q for q in right if q[0] == p[0]), None)
            if match:
                left.remove(p), right.remove(match)
                common += sum(n for _, n in p[1])
        left, right = Counter(c for _, cs in left for c in cs), Counter(c for _, cs in right for c in cs)
        common += sum(n * k for (_, n), k in (left & right).items())
        return 2 * common / total if total else 0.0

    order = sorted((i for i in ids if i is not None), reverse=True)
    text = {i: t or "" for i, t in zip(ids, texts) if i is not None}
    for a, b in zip(order, order[1:]):
        edited = text[a][: len(text[a]) - len(text[a]) // 2] + text[b][: len(text[a]) // 2]
        assert by[a]["near_next"] == pytest.approx(shared(text[a], text[b])) and by[a]["near_edited"] == pytest.approx(shared(text[a], edited))
    assert by[9]["near_next"] > 0.5 and by[7]["near_next"] == 1.0
    nulls = [r for r in got if r["doc_id"] is None]
    assert sorted(r["n_chars"] for r in nulls) == [1, 3, 3] and max(r["near_next"] for r in nulls) == 1.0


# --- 9 ---


def test_mix_of_long_texts_and_rows_without_identifier(spark):
    rows = [(None, f"w{i} " * (i % 7 + 1), "a") for i in range(300)] + [(1, "x " * 50_000, "b"), (2, "y " * 400, "c")]
    got = fair_mix.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).toPandas()
    assert len(got) == len(rows) and (got.taken <= 2 * got["size"]).all() and got["size"].max() == 50_000


# --- 10 ---


def test_empty_target_scores_nothing(spark):
    rows = [(i, "a b c " * (i + 1)) for i in range(10)] + [(None, "a b"), (3, "a b c " * 4), (77, None), (78, "word " * 30_000)]
    table = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as chunk", "'y' as blob", "2 as part")
    got = lm_diff.cross_entropy_difference(table, spark.range(0).toDF("doc_id")).collect()
    assert len(got) == len(rows) and all(r["score"] in (0.0, None) for r in got) and sum(r["score"] is None for r in got) == 1
    assert lm_diff.cross_entropy_difference(table.where("false"), spark.range(0).toDF("doc_id")).count() == 0


# --- pipeline ---


def test_pipeline_of_an_empty_table_and_without_labels(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([], schema).write.parquet(str(tmp_path / "a" / "documents.parquet"))
    assert pipeline.run(spark, str(tmp_path / "a")).count() == 0
    rows = [(i, f"some words of document number {i} " * 5, None, "s", 1) for i in range(5)] + [(9, "123", None, "s", 1), (10, "word " * 50_000, None, None, 1)]
    spark.createDataFrame(rows, schema).write.parquet(str(tmp_path / "b" / "documents.parquet"))
    kept = pipeline.identify_language(spark, spark.read.parquet(str(tmp_path / "b" / "documents.parquet")), "")
    assert sorted(r["doc_id"] for r in kept.collect()) == [0, 1, 2, 3, 4, 10]


def test_near_duplicates_of_the_pipeline_against_all_pairs(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(11)
    base = [[rng.choice("abcdefghij") * rng.randint(1, 4) for _ in range(rng.randint(5, 60))] for _ in range(12)]
    texts = []
    for _ in range(90):
        words = list(rng.choice(base))
        for _ in range(rng.choice((0, 0, 1, 1, 2))):
            words[rng.randrange(len(words))] = rng.choice("xyz")
        texts.append(" ".join(words))
    table = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    sets = [{tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for w in (re.findall(r"\S+", t) for t in texts)]
    home = list(range(len(texts)))
    for a in range(len(texts)):
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((home[a], home[b]))
                home = [x if h == y else h for h in home]
    kept = pipeline.drop_near_duplicates(spark, table, "")
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(set(home)) and kept.columns == table.columns
