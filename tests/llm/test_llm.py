"""Training-data operators against brute force, exact round trips and held-out accuracy, with their edge cases."""

import hashlib
import tracemalloc
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from knobwise.llm import common, exact_dedup, html_text, jaccard_join, language, line_dedup, mixing, pieces, quality, sharding, video
from knobwise.llm.components import connected_components
from knobwise.llm.registry import queries

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
EDGE = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, "The cat sat on the mat and looked at the dog", "en", "a", 44), (4, "The cat sat on the mat and looked at the dog", "en", None, 44),
    (4, "The cat sat on the mat and looked at the dog", "en", None, 44), (5, " The cat  sat on\tthe mat and looked at the dog\n", "fr", "b", 48), (6, "123 !!", "de", "b", 6), (None, "x", None, "c", 1), (7, "word " * 30_000, "en", "c", 150_000),
    (8, "▁ é漢😀 \x00 end".encode("utf-16", "surrogatepass").decode("utf-16"), "de", "c", 9),
]


@pytest.fixture(scope="module")
def edge(spark):
    # extra columns with names that operators use themselves
    return spark.createDataFrame(EDGE, DOCS).withColumns({"score": F.lit("mine"), "key": F.lit(1), "id": F.lit("x")})


@pytest.fixture(scope="module")
def empty(edge):
    return edge.where("false")


def test_exact_dedup_brute_force(edge, empty):
    got = sorted((r["doc_id"] is None, r["doc_id"], r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in exact_dedup.exact_dedup(edge, digest_all=True).collect() if r["doc_id"] is not None)
    norm = lambda t: "".join(c for c in t or "" if c not in " \t\n\x0b\x0c\r")
    assert len(got) == len(EDGE) - 1
    for _, i, keep, size, _, sha in got:
        mine = next(t for j, t, *_ in EDGE if j == i)
        same = [(j, t) for j, t, *_ in EDGE if norm(t) == norm(mine)]
        assert size == len(same) and sha == hashlib.sha256(norm(mine).encode()).hexdigest()
        assert keep == min((-len(t or ""), j) for j, t in same)[1]
    assert [(i, k) for _, i, _, _, k, _ in got if i == 4] == [(4, False), (4, False)]
    kept = exact_dedup.keep_first(edge)
    assert kept.columns == edge.columns and sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 5, 6, 7, 8]
    twice = edge.where("doc_id in (5, 6)").unionByName(edge.where("doc_id in (5, 6)"))
    assert sorted(r["doc_id"] for r in exact_dedup.keep_first(twice).collect()) == [5, 6]
    assert exact_dedup.exact_dedup(empty).count() == 0


def test_hilbert_neighbours_and_bijection():
    side = np.arange(8)
    x = np.stack(np.meshgrid(side, side, side, indexing="ij"), -1).reshape(-1, 3)
    h = sharding.hilbert_index(x, 3)
    assert sorted(h.tolist()) == list(range(512))
    assert (np.abs(np.diff(x[np.argsort(h)], axis=0)).sum(axis=1) == 1).all()


@pytest.mark.parametrize("law", ["rows", "bytes"])
def test_shards_by_both_laws(spark, edge, empty, law):
    def run(df):
        df = df.select("doc_id", (F.octet_length(F.coalesce("text", F.lit(""))) + 1).alias("size"), "lang")
        return sharding.hilbert_shards(df, [sharding.category_cell(F.col("lang")), sharding.size_cell(F.col("size"))], [F.col("doc_id"), F.col("size")], F.col("size"), 4, law)

    rows = run(edge).collect()
    assert len(rows) == len(EDGE)
    for s in range(4):
        slots = sorted(r["slot"] for r in rows if r["shard"] == s)
        assert slots == list(range(len(slots)))
    if law == "rows":
        n = [sum(r["shard"] == s for r in rows) for s in range(4)]
        assert max(n) - min(n) <= 1
    assert [(r["doc_id"], r["shard"]) for r in sorted(rows, key=lambda r: (r["shard"], r["slot"]))] == [(r["doc_id"], r["shard"]) for r in sorted(run(edge.repartition(5)).collect(), key=lambda r: (r["shard"], r["slot"]))]
    assert run(empty).count() == 0


def test_mixing_reaches_targets_and_caps(spark, edge, empty):
    docs = spark.range(600).select(F.col("id").alias("doc_id"), F.expr("repeat('w ', cast(1 + id % 40 as int))").alias("text"), F.when(F.col("id") < 300, "a").when(F.col("id") < 500, "b").when(F.col("id") < 590, "c").alias("source"))
    rows = mixing.mix_sources(docs).collect()
    by = {}
    for r in rows:
        assert 0 <= r["taken"] <= 2 * r["size"] and (r["size"] == 0 or r["taken"] % r["size"] == 0)
        by.setdefault(r["source"], [r["target"], r["source_size"], 0])[2] += r["taken"]
    total = sum(r["size"] for r in rows)
    assert sum(t for t, _, _ in by.values()) == pytest.approx(1.5 * total)
    assert all(t <= 2 * s + 1e-6 and abs(took - t) <= 40 for t, s, took in by.values())
    free = [(t, w) for (t, s, _), w in ((by["a"], 3), (by["b"], 1), (by["c"], 2), (by[None], 3)) if t < 2 * s - 1e-6]
    assert len({round(t / w, 6) for t, w in free}) == 1
    assert mixing.mix_sources(edge).count() == len(EDGE) and mixing.mix_sources(empty).count() == 0


def test_word_count_takes_six_blanks_only(spark):
    df = spark.createDataFrame([("a\x0bb\x0cc\td\r\ne  f g", 1), (None, 2), ("  ", 3)], "t string, i int")
    assert [r[0] for r in df.orderBy("i").select(mixing.word_count(F.col("t"))).collect()] == [6, 0, 0]


def _brute_components(texts, width, percent):
    sets = []
    for t in texts:
        w = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "").encode().split()
        sets.append({tuple(w)} if 0 < len(w) < width else {tuple(w[i : i + width]) for i in range(len(w) - width + 1)})
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= percent * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return [len(s) for s in sets], [find(i) for i in range(len(texts))]


@pytest.mark.parametrize(("width", "percent"), [(4, 85), (5, 80)])
def test_jaccard_components_brute_force(spark, width, percent):
    rng = np.random.default_rng(4)
    vocab = [f"w{i}" for i in range(60)]
    texts = [None, "", "one", "one", "one two three", "A b c d", "a B c d"]
    for _ in range(12):
        base = [vocab[i] for i in rng.integers(0, 60, rng.integers(15, 120))]
        for _ in range(rng.integers(1, 9)):
            w = list(base)
            for k in rng.integers(0, len(w), rng.integers(0, max(2, len(w) // 25))):
                w[k] = vocab[rng.integers(0, 60)]
            texts.append(" ".join(w[: len(w) - rng.integers(0, 4)]))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.jaccard_components(df, width=width, percent=percent).collect()}
    n, comp = _brute_components(texts, width, percent)
    assert got == {i: (n[i], comp[i]) for i in range(len(texts))}


def test_jaccard_edge_rows(edge, empty):
    got = [(r["doc_id"], r["component_id"]) for r in jaccard_join.jaccard_components(edge).collect()]
    assert len(got) == len(EDGE)
    assert dict(g for g in got if g[0] is not None) | {} == {1: 1, 2: 2, 3: 3, 4: 3, 5: 3, 6: 6, 7: 7, 8: 8}
    assert jaccard_join.jaccard_components(empty).count() == 0


def test_prefix_tree_walk_equals_brute_force():
    rng = np.random.default_rng(0)
    sets = [np.unique(rng.integers(0, 400, rng.integers(1, 300)).astype(np.uint64)) for _ in range(40)]
    sets += [np.unique(np.concatenate([s[: len(s) - 3], [np.uint64(999)]])) for s in sets[:20]]
    tree = jaccard_join.PrefixTree(sets)
    for s in sets:
        want = [j for j, t in enumerate(sets) if 100 * len(np.intersect1d(s, t)) >= 85 * len(np.union1d(s, t))]
        assert sorted(tree.walk(s).tolist()) == want


@pytest.mark.parametrize("parts", [16, 0])
def test_large_blocks_are_cut_without_losing_links(spark, monkeypatch, parts):
    monkeypatch.setattr(jaccard_join, "BLOCK_BYTES", 600)
    monkeypatch.setattr(jaccard_join, "FAMILY_PARTS", parts)
    base = [f"v{i}" for i in range(40)]
    texts = [" ".join(base[:38] + [f"x{i}", f"y{i}"]) for i in range(30)] + [" ".join(base[:20] + [f"z{i}" for i in range(k, k + 20)]) for k in range(10)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in jaccard_join.jaccard_components(df).collect()}
    assert got == dict(enumerate(_brute_components(texts, 4, 85)[1]))


def test_components_of_a_path_and_a_star(spark):
    edges = [(i, i + 1) for i in range(20)] + [(100, k) for k in range(101, 140)] + [(7, 7)]
    got = {r["node"]: r["comp"] for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(21)) and all(got[k] == 100 for k in range(100, 140))
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_line_dedup_keeps_first_copies(spark, edge, empty):
    passage = [f"passage line {i} " + "lorem ipsum dolor sit amet " * 3 for i in range(5)]
    one = " ".join(f"w{i}" for i in range(60))
    docs = [(1, "\n".join(["start", *passage, "end"])), (2, "\n".join(["other", "", *passage, "tail"])), (3, "\n".join([one, "a", one, "b"])), (4, "short\nshort\nshort"), (5, None), (6, "\n".join(passage[1:4]))]
    got = {r["doc_id"]: r["removed"] for r in line_dedup.repeated_lines(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == {1: [], 2: [2, 3, 4, 5, 6], 3: [2], 4: [], 5: [], 6: [0, 1, 2]}
    df = spark.createDataFrame(docs, "doc_id long, text string")
    left = {r["doc_id"]: r["text"] for r in line_dedup.without_lines(df, line_dedup.repeated_lines(df)).collect()}
    assert left[2] == "other\n\ntail" and left[3] == f"{one}\na\nb" and left[5] is None and left[6] == ""
    assert line_dedup.repeated_lines(edge).count() == len(EDGE) and line_dedup.repeated_lines(empty).count() == 0


def test_line_dedup_brute_force(spark):
    rng = np.random.default_rng(4)
    # lines of over MIN_WORDS words: each is a run of its own, so a line goes exactly if it stands earlier
    stock = [f"s{k} " + " ".join(f"w{(k * 7 + j) % 90}" for j in range(line_dedup.MIN_WORDS)) for k in range(9)]
    docs = [(int(i), "\n".join(stock[k] for k in rng.integers(0, 9, rng.integers(1, 7)))) for i in range(40)]
    docs += [docs[3], (50, None)]
    got = sorted((r["doc_id"], tuple(r["removed"])) for r in line_dedup.repeated_lines(spark.createDataFrame(docs, "doc_id long, text string").repartition(5)).collect())
    seen: set = set()
    want, last = [], None
    for i, t in sorted(docs, key=lambda d: d[0]):
        if (i, t) == last:
            want.append(want[-1])
            continue
        lines, gone, last = (t or "").split("\n") if t else [], [], (i, t)
        for k, line in enumerate(lines):
            if line in seen:
                gone.append(k)
            seen.add(line)
        want.append((i, tuple(gone)))
    assert got == sorted(want)


def test_language_model_on_held_out_documents(spark, sf, edge, empty):
    rows = queries()["op1_language_id"](spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").collect()
    out = [r for r in rows if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    assert sum(r["lang"] == r["lang_pred"] for r in out) >= 0.97 * len(out)
    model = language.train_language_model(spark.read.parquet(f"{sf}/documents.parquet"))
    assert 0 < (model.weights != 0).mean() < 0.5
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identify(edge, model).collect()}
    assert got[1] == got[2] == got[6] == ("und", 0.0) and got[4][0] in model.langs and 0 <= got[7][1] <= 1
    assert language.keep_identified(edge, model, 0.0).columns == edge.columns
    none = language.train_language_model(empty)
    assert none.predict(["abc", None])[0] == ["und", "und"]


def test_language_windows_add_up(monkeypatch, spark, sf):
    model = language.train_language_model(spark.read.parquet(f"{sf}/documents.parquet"), max_docs=100)
    texts = ["the cat and the dog " * 50, "le chat et la souris " * 30, ""]
    whole = model.predict(texts)[1]
    monkeypatch.setattr(language, "WINDOW", 64)
    assert np.allclose(model.predict(texts)[1], whole)


def test_language_holds_little_at_once(spark, edge):
    rng = np.random.default_rng(0)
    model = language.LanguageModel([*"abcdefgh"], rng.normal(size=(language.BUCKETS, 8)).astype(np.float32), np.zeros(8), 1.0)
    long = "the cat and the dog " * 50_000
    model.predict(["first"])  # makes the table of letters
    tracemalloc.start()
    langs, scores = model.predict([long, *[long[:100_000]] * 10])
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40e6 and langs == [langs[0]] * 11 and np.allclose(scores, scores[0], rtol=1e-3)
    kept = language.keep_identified(edge, model, 0.0)
    assert kept.columns == edge.columns and "__text" not in kept._jdf.queryExecution().analyzed().toString()  # a text goes to the worker once
    assert sorted(r["text"] for r in kept.collect()) == sorted(t for _, t, *_ in EDGE if t and any(map(str.isalpha, t)))


def test_a_worker_drops_what_another_operator_held(spark, edge):
    def held(batches):
        for batch in batches:
            yield batch.from_arrays([common.pa.array([len(pieces._ENCODERS)], common.pa.int64())], ["n"])

    tasks = spark.range(8).repartition(8)
    pieces.encode_pieces(edge.repartition(8)).collect()
    assert sum(r["n"] for r in tasks.mapInArrow(held, "n long").collect()) > 0
    tasks.mapInArrow(common.lean(held, "pieces"), "n long").collect()
    assert sum(r["n"] for r in tasks.mapInArrow(held, "n long").collect()) > 0
    assert sum(r["n"] for r in tasks.mapInArrow(common.lean(held), "n long").collect()) == 0


def test_temperature_is_finite_and_calibrates():
    y = np.array([0, 1] * 50)
    sure = np.stack([np.where(y == 0, 9.0, -9.0), np.where(y == 0, -9.0, 9.0)], 1)
    assert 0.05 < language.fit_temperature(sure, y) < 20
    wrong = np.where(np.arange(100)[:, None] % 4 == 0, -sure, sure)
    assert language.fit_temperature(wrong, y) > 5


def test_video_round_trip_and_reference_decoder(spark, edge, empty):
    rng = np.random.default_rng(0)
    data = [b"", b"a", rng.bytes(5000), b"\xff" * 3000, b"\0" * 64, bytes(range(256)) * 9]
    media = video.to_media(data)
    clips = video.Clips(media)
    assert all(p[:k] == d and len(p) % 64 == 0 and p and not p[k:].strip(b"\0") for d, p, k in zip(data, clips.payloads, clips.kept, strict=True))
    jvm = spark._jvm
    for d, m in zip(data, media, strict=True):  # the frames are plain JPEG for another decoder as well
        at, n = video.read_index(m)[0][0]
        image = jvm.javax.imageio.ImageIO.read(jvm.java.io.ByteArrayInputStream(m[at : at + n]))
        seen = [image.getRaster().getSample(8 * c + 3, 8 * r + 5, 0) for r in range(image.getHeight() // 8) for c in range(64)][:40]
        assert seen == list((d + b"\0" * 64)[:40])
    rows = {r["doc_id"]: r for r in video.media_digests(edge).collect()}
    text = EDGE[2][1].encode()
    padded = text + b"\0" * (-len(text) % 64)
    assert rows[3]["payload_sha256"] == hashlib.sha256(padded).hexdigest() and rows[3]["tail_crc32"] == zlib.crc32(padded[-64:]) and rows[3]["n_bytes"] == len(text)
    assert rows[1]["payload_bytes"] == rows[2]["payload_bytes"] == 64 and rows[3]["media_sha256"] == rows[4]["media_sha256"]
    back = video.stored_texts(video.with_media(edge)).collect()
    assert sorted((r["doc_id"] or 0, r["text"]) for r in back) == sorted((i or 0, t or "") for i, t, *_ in EDGE)
    assert video.media_digests(empty).count() == 0


def test_shots_are_cut_where_histograms_jump(spark):
    scenes = b"a" * 1024 * 8 + b"\xf0" * 1024 * 5 + b"a" * 1024 * 4
    clips = video.Clips(video.to_media([scenes]))
    assert clips.shots[0][0] == 17 and clips.shots[0][2].tolist() == [0, 8, 13]
    df = spark.createDataFrame([(1, "a" * 1024 * 8 + "z" * 1024 * 5), (2, None)], "doc_id long, text string")
    rows = video.clip_rows(video.with_media(df)).where("doc_id = 1").orderBy("clip").collect()
    assert [(r["first_frame"], r["frames"], r["start_ms"], r["end_ms"]) for r in rows] == [(0, 8, 0, 320), (8, 5, 320, 520)]
    with pytest.raises(ValueError, match="AVI"):
        video.read_index(b"no video at all")


PAGE = """<html><head><title>T</title></head><body><header class="top"><h1>Site</h1></header><nav><a href="/">home</a></nav><div id="wrap"><div class="sidebar-2"><p>side stuff long long long long long long</p></div>
<div class="post post-{n}"><h2>Title &amp; more</h2><p>First para<br>with <b>bold</b> and&nbsp;space.<p>Second para. <span class="ad-inline">BUY</span> end</p><ul><li>one<li>two</ul><script>var t="</p>"</script>
<div class="cookie-notice">we use cookies</div><form><p>Name</p></form><section id="comments"><p>nice post!!! long long long comment text here</p></section></div></div><footer>foot</footer></body></html>"""


def test_main_text_of_pages(spark):
    rows = [(i, f"https://u@Blog.Example.com:80/{i}", PAGE.format(n=i)) for i in range(4)] + [(9, None, None), (10, "x", ""), (11, "https://blog.example.com/x", "<p>lone <i>text</i></p>"), (11, "https://blog.example.com/x", "<p>lone <i>text</i></p>"), (12, "http://a/b", "<div <p>broken & <b>odd")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({"host": F.lit(1), "path": F.lit(2)})
    got = [(r["page_id"], r["text"], r["n_chars"]) for r in html_text.extract_pages(df).collect()]
    want = "Title & more\n\nFirst para with bold and space.\n\nSecond para. end\n\none\n\ntwo"
    assert sorted(g for g in got if g[0] < 4) == [(i, want, len(want)) for i in range(4)]
    rest = {g[0]: g[1] for g in got if g[0] >= 9}
    assert rest[9] == rest[10] == "" and rest[11] == "lone text" and "odd" in rest[12] and len(got) == len(rows)
    paths = {r["host"]: r["path"] for r in html_text.host_paths(df).collect()}
    assert paths["blog.example.com"] == "html>body>div>div.post.post-#"
    assert html_text.extract_pages(df.where("false")).count() == 0


def test_consensus_overrules_a_page_s_own_choice():
    page = html_text.Page("<body><div class='main'><p>short but right text</p></div><div class='junk'><p>" + "other words here " * 4 + "</p></div></body>")
    assert page.extract("body>div.main") == "short but right text" and page.extract("body>div.none").startswith("other")


def test_pages_keep_all_parts_of_an_article():
    part = lambda k: f"<p>part {k} " + "word " * 40 + "</p>"
    tell = lambda source, winner=None: [b.split()[1] for b in html_text.Page(source).extract(winner).split("\n\n")]
    four = "<body><article><h1>title 0</h1>" + "".join(f"<section>{part(k)}</section>" for k in "1234") + "</article></body>"
    assert tell(four, "body>article>section") == ["0", "1", "2", "3", "4"]
    assert tell(f"<body><div class='post'><div class='lead'>{part(1)}</div><div class='more'><p>part 2 {'word ' * 30}</p></div></div></body>") == ["1", "2"]
    assert tell(f"<body><section>{part(1)}</section><section><p>part 2 {'word ' * 30}</p></section></body>") == ["1", "2"]
    half = f"<body><div class='post'><div class='lead'>{part(1)}</div>{part(2)}{part(3)}</div></body>"
    assert tell(half, "body>div.post>div.lead") == ["1", "2", "3"]
    links = f"<body><div><div class='text'>{part(1)}</div><div class='right'>" + "<p><a href='x'>part 9 other page of this site</a></p>" * 5 + "</div></div></body>"
    assert tell(links) == ["1"]


def test_names_leave_out_only_what_they_name():
    text = lambda source: html_text.Page(source).extract(None)
    for start in ("<body class='has-sidebar'><div>", "<body class='sidebar'><div>", "<body><div id='content' class='with-sidebar'>", "<body><div class='widget'>", "<body><form id='all'><div>", "<body style='display:none'><div>"):
        assert text(start + "<p>long text of the page</p></div>") == "long text of the page"
    inner = "<h2 id='social-policy'>Social policy</h2><h2 id='share'>Share</h2><p class='share-price'>price up</p><p data-class='ad'>more</p><p title='the hidden city'>see <a href=\"/hidden-valley\">the valley</a></p>"
    assert text(f"<body><article>{inner}<p class='share-links'>tweet</p><div class='socialBox'>x</div><p hidden>no</p><p class=ad>buy</p></article>") == "Social policy\n\nShare\n\nprice up\n\nmore\n\nsee the valley"
    assert text("<body><nav>home</nav><footer>end</footer></body>") == ""


def test_pieces_equal_the_library_without_dropout_and_decode_with_it(spark, edge, empty):
    import sentencepiece

    with open(pieces.MODEL, "rb") as f:
        model = f.read()
    v, sp = pieces.Vocabulary.load(model), sentencepiece.SentencePieceProcessor(model_proto=model)
    texts = ["", " ", "  Hello  world\n\tfoo\r\n", "漢字 \U0001f600é\x00\x85", "a" * 300 + " " * 100 + "xyz" * 50, "\n\n \n", "Enpaeux leaux le ouè eauenaux. Elle"]
    plain = pieces.Encoder(v, 0, 0.0)
    for t, got in zip(texts, plain.encode(texts, [0] * len(texts)), strict=True):
        assert np.frombuffer(got, np.int32).tolist() == sp.encode(t) and plain.decode(np.frombuffer(got, np.int32)) == t.encode()
    words = [pieces.MARK + w for w in ("reading", "unbelievable", "the", "aaaaaaaaaa", "x" * 90)]
    keys = pieces.word_keys(words, 3)
    for rate in (0.0, 0.1, 0.5, 1.0):
        for w, k, got in zip(words, keys, pieces.segment(v, words, 3, rate), strict=True):
            assert np.frombuffer(got, np.int32).tolist() == pieces.naive(v, w, k, rate) == pieces.agenda(v, w, k, rate)
    rows = pieces.encode_pieces(edge).collect()
    assert len(rows) == len(EDGE) and all(r["lossless"] and r["n_tokens"] == len(r["token_ids"]) for r in rows)
    back = {r["doc_id"]: r["text"] for r in pieces.decode_pieces(pieces.encode_pieces(edge)).collect()}
    assert back[8] == EDGE[-1][1] and back[1] == ""
    again = {(r["doc_id"], tuple(r["token_ids"])) for r in pieces.encode_pieces(edge.repartition(3)).collect()}
    assert again == {(r["doc_id"], tuple(r["token_ids"])) for r in rows}
    text = "Enpaeux leaux le ou eauenaux unbelievable reading comprehension " * 20
    many = spark.createDataFrame([(i, text) for i in range(40)], "doc_id long, text string")
    assert len({tuple(r["token_ids"]) for r in pieces.encode_pieces(many).collect()}) > 1
    assert pieces.encode_pieces(empty).count() == 0


def test_pieces_are_drawn_for_each_document_and_position(spark):
    with open(pieces.MODEL, "rb") as f:
        v = pieces.Vocabulary.load(f.read())
    enc = pieces.Encoder(v, 0, 0.3)
    texts = ["reading unbelievable reading a " + "x" * 90 + " reading"] * 30 + ["unbelievable comprehension"] * 30
    docs = [pieces.doc_key(i, 0) for i in range(len(texts))]
    for _ in range(3):  # what is remembered changes nothing
        for t, d, got in zip(texts, docs, enc.encode(texts, docs), strict=True):
            words = [pieces.MARK + w for w in t.split()]
            keys = pieces.position_keys([d], [len(words)])
            assert np.frombuffer(got, np.int32).tolist() == [x for w, k in zip(words, keys, strict=True) for x in pieces.naive(v, w, k, 0.3)]
    assert enc.child
    df = spark.createDataFrame([(i, "unbelievable") for i in range(200)], "doc_id long, text string")
    assert len({tuple(r["token_ids"]) for r in pieces.encode_pieces(df, dropout=0.3).collect()}) > 4


def test_quality_on_held_out_documents(spark, sf, edge, empty):
    out = queries()["op10_quality"](spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").collect()
    assert sum(r["predicted"] == r["quality"] for r in out) >= 0.85 * len(out) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in out)
    labels = spark.createDataFrame([(3, 1), (3, 0), (6, 0), (99, 1), (None, 1)], "doc_id long, quality int")
    assert quality.score_documents(edge, labels).count() == len(EDGE)
    assert {r["score"] for r in quality.score_documents(edge, labels.where("false")).collect()} == {0.5}
    assert quality.score_documents(empty, labels).count() == 0


def test_discriminant_equals_the_densities():
    rng = np.random.default_rng(0)
    a, b = rng.normal(size=(200, 3)), rng.normal(size=(300, 3)) * 2 + 1
    n, sums = np.array([200.0, 300.0]), np.array([a.sum(0), b.sum(0)])
    m = quality.fit(n, sums, np.array([a.T @ a, b.T @ b]), 0, 0, 0)
    x = rng.normal(size=(5, 3))
    dens = [np.log((k + 1) / 502) - 0.5 * (np.einsum("ij,jk,ik->i", x - s.mean(0), np.linalg.inv(np.cov(s.T, bias=True)), x - s.mean(0)) + np.linalg.slogdet(np.cov(s.T, bias=True))[1]) for k, s in ((200, a), (300, b))]
    assert np.allclose(m.score(x), 1 / (1 + np.exp(dens[0] - dens[1])))


def test_pipeline_stages(spark, sf, edge):
    import corpus_pipeline as p

    docs = edge.select("doc_id", "text", "lang", "source", "n_chars")
    assert len(p.STAGES) == 5
    for k, (_, step) in enumerate(p.STAGES):
        out = step(spark, docs, sf)
        if k < 4:
            assert out.columns == docs.columns
        assert out.count() > 0
    near = p.near_copies(spark, docs, sf)
    assert {r["doc_id"] for r in near.collect()} >= {1, 2, 3, 6, 7, 8}
    assert not {r["doc_id"] for r in near.collect()} & {4, 5}
    mixed = p.mixed_sources(spark, docs.where("doc_id in (3, 5, 7)"), sf).groupBy("doc_id").count().collect()
    assert all(r["count"] in (1, 2) for r in mixed)


def test_pipeline_keeps_rows_apart_that_share_an_id(spark, sf):
    import corpus_pipeline as p

    a, b, c = (" ".join(f"{x}{i}" for i in range(60)) for x in "wvu")
    near = [(1, a, "en", "s", 1), (2, a + " x", "en", "s", 1), (2, b, "en", "t", 1), (None, c, "en", "s", 1), (None, c + " y", "en", "t", 1), (9, "only three words", "en", "s", 2), (9, "only three words", "en", "s", 2), (None, None, "en", "s", 2)]
    got = [(r["doc_id"], (r["text"] or "")[:3]) for r in p.near_copies(spark, spark.createDataFrame(near, DOCS), sf).collect()]
    assert sorted(got, key=str) == sorted([(1, "w0 "), (2, "v0 "), (None, "u0 "), (9, "onl"), (None, "")], key=str)
    rows = [(1, "a b c", "en", "s", 1), (1, "d e f g", "en", "s", 1), (None, "h i j", "en", "s", 1), (None, "k l", "en", "s", 1), (3, "m n", "en", "t", 1), (3, "m n", "en", "t", 1), (4, "", "en", "t", 1), (5, "x " * 50, "en", None, 1)]
    docs = spark.createDataFrame(rows, DOCS)
    want: dict = {}
    # all rows of a kind are alike, so the plan's repetitions by id, source and size are those of the rows
    for r in mixing.mix_sources(docs).collect():
        key = (r["doc_id"], r["source"], r["size"])
        want[key] = want.get(key, 0) + (r["taken"] // r["size"] if r["size"] else 0)
    out: dict = {}
    for r in p.mixed_sources(spark, docs, sf).collect():
        key = (r["doc_id"], r["source"], len(r["text"].split()))
        out[key] = out.get(key, 0) + 1
    assert out == {k: n for k, n in want.items() if n}


def test_pipeline_equals_its_parts_on_whole_documents(spark, sf):
    """All stages on the small table against brute force: language by the model alone, equal texts, shingle sets of all pairs, the mix by its plan, ids that decode to the texts."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    known = p.language_id(spark, docs, sf).cache()
    model = language.train_on_documents(docs)
    rows = docs.collect()
    langs, scores = model.predict([r["text"] for r in rows])
    assert {r["doc_id"] for r in known.collect()} == {r["doc_id"] for r, n, s in zip(rows, langs, scores, strict=True) if n != "und" and s >= p.LEAST_SCORE}
    norm = lambda t: "".join(c for c in t or "" if c not in " \t\n\x0b\x0c\r")
    best: dict = {}
    for r in known.collect():
        key = (-len(r["text"] or ""), r["doc_id"])
        best[norm(r["text"])] = min(best.get(norm(r["text"]), key), key)
    single = p.exact_copies(spark, known, sf).cache()
    assert sorted(r["doc_id"] for r in single.collect()) == sorted(i for _, i in best.values())
    hashes = jaccard_join.WordHashes()
    sets = {r["doc_id"]: set(jaccard_join.shingle_set((r["text"] or "").encode(), hashes, 5).tolist()) for r in single.collect()}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for k, i in enumerate(ids):
        for j in ids[k + 1 :]:
            common = len(sets[i] & sets[j])
            if common and 100 * common >= 80 * (len(sets[i]) + len(sets[j]) - common):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    near = p.near_copies(spark, single, sf).cache()
    assert sorted(r["doc_id"] for r in near.collect()) == [i for i in ids if find(i) == i]
    plan = {r["doc_id"]: r["taken"] // r["size"] for r in mixing.mix_sources(near).where("size > 0").collect()}
    mixed = p.mixed_sources(spark, near, sf).cache()
    assert {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()} == {i: n for i, n in plan.items() if n}
    coded = p.piece_ids(spark, mixed, sf)
    texts = {r["doc_id"]: r["text"] for r in mixed.collect()}
    back = pieces.decode_pieces(coded).collect()
    assert len(back) == mixed.count() and all(r["text"] == texts[r["doc_id"]] for r in back)
