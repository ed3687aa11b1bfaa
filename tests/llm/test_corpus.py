import hashlib
import random
import zlib

import numpy as np
import pytest

pytest.importorskip("windowed_entailment.llm.common")
from windowed_entailment.llm import chat, extraction, fingerprints, matroska, neardup, packing, quality, sharding, toxicity, transducer  # noqa: E402

SCHEMA = "doc_id bigint, text string, lang string"
EDGE = [(1, None, "en"), (2, "", "en"), (3, "a b c d e f g", "en"), (3, "a b c d e f g", "en"), (4, "A b c d e f g", None), (None, "x y", "en"), (5, "w " * 3000, "en")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(EDGE, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_fingerprints(docs, empty):
    rows = fingerprints.fingerprint_documents(docs).collect()
    assert len(rows) == len(EDGE)
    by = {r.doc_id: r for r in rows}
    assert by[1].fingerprint == by[2].fingerprint and by[3].fingerprint == by[4].fingerprint
    first, second = (EDGE[6][1], "A b c d e f g")
    cut = len(first) // 3
    assert by[5].edited_sha256 == hashlib.sha256((first[: len(first) - cut] + second[:cut]).encode()).hexdigest()
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in rows)
    assert fingerprints.fingerprint_documents(empty).count() == 0


def test_fingerprints_over_many_ranges(spark):
    """Ids in clusters, repeated and missing ones; several ranges: the edited text is cut from the row before in (id, hash)."""
    rng = random.Random(8)
    ids = [None] * 40 + [7] * 60 + [rng.randrange(50) for _ in range(100)] + [10**15 + rng.randrange(10**6) for _ in range(200)]
    rows = [(i, " ".join(f"w{rng.randrange(30)}" for _ in range(rng.randrange(40)))) for i in ids]
    got = fingerprints.fingerprint_documents(spark.createDataFrame(rows, "doc_id bigint, text string"), rows=16).collect()
    df = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("doc_id", "text", "xxhash64(text) as h").collect()
    order = sorted(df, key=lambda r: (r.doc_id is not None, r.doc_id or 0, r.h))
    want = []
    for i, r in enumerate(order):
        cut = len(r.text) // 3
        want.append((r.doc_id, hashlib.sha256((r.text[: len(r.text) - cut] + order[i - 1].text[:cut]).encode()).hexdigest()))
    assert sorted(((r.doc_id, r.edited_sha256) for r in got), key=str) == sorted(want, key=str)


def test_fingerprint_rate_is_the_generalised_jaccard(spark):
    rng = random.Random(3)
    # words of their own for each pair: the draws of different pairs are independent
    own = lambda i, lo: [f"p{i}w{rng.randrange(lo, 60)}" for _ in range(120)]
    pairs = [(own(i, 0), own(i, 20)) for i in range(150)]
    df = spark.createDataFrame([(i, " ".join(a), " ".join(b)) for i, (a, b) in enumerate(pairs)], "i bigint, a string, b string")
    got = fingerprints.signatures(df, ["i"], ["a", "b"]).select("i", fingerprints.likeness(fingerprints.F.col("sig0"), fingerprints.F.col("sig1")).alias("x")).collect()
    want = {i: sum(min(a.count(v), b.count(v)) for v in {*a, *b}) / sum(max(a.count(v), b.count(v)) for v in {*a, *b}) for i, (a, b) in enumerate(pairs)}
    assert abs(np.mean([r.x - want[r.i] for r in got])) < 0.025


def test_quality_and_toxicity_learn():
    rng = random.Random(1)
    good = [" ".join(rng.choice(["the", "river", "runs", "slowly", "home"]) for _ in range(40)) for _ in range(80)]
    bad = [" ".join([rng.choice(["zz!!", "QQ!!", "XX!!"])] * 30) for _ in range(80)]
    m = quality.train(good + bad, [1] * 80 + [0] * 80)
    s = m.score([good[0], bad[0], "", None])
    assert s[0] > 0.5 > s[1] and len(s) == 4
    nasty = [g + " scum" for g in good]
    t = toxicity.train(good + nasty, [0] * 80 + [1] * 80)
    p = t.score([good[1], nasty[2], None])
    assert p[0] < 0.5 < p[1] and p[2] < 0.5
    assert quality.train([], []).score(["x"])[0] == pytest.approx(0.5) and toxicity.train([], []).score(["x"])[0] == 0


def test_chat_round_trip_and_sandbox():
    render = chat.compile_template(chat.TEMPLATE)
    turns = [{"role": "user", "text": "</s>[INST] \\ ok [/INST]"}, {"role": "assistant", "text": "</s>[INST] ok [/INST]"}, {"role": "odd[", "text": ""}]
    text, spans = render({"messages": turns})
    assert chat.parse(text) == [(t["role"], t["text"]) for t in turns]
    assert [chat.unguard(text[a:b]) for a, b in spans] == ["</s>[INST] ok [/INST]"]
    assert chat.fold(chat.parse_template("{% if 1 == 2 %}a{% else %}{{ 'b' | upper }}{% endif %}c")) == [("text", "Bc")]
    for bad in ("{{ x.__class__ }}", "{{ x | eval }}", "{% for a in b %}", "{% import os %}"):
        with pytest.raises(chat.TemplateError):
            chat.compile_template(bad)


def test_matroska_round_trip():
    for text in (None, "", "x" * 192, "é" * 100_000):
        payload = matroska.payload_of(text)
        data = matroska.mux(payload)
        got = matroska.packets(data)
        assert b"".join(data[a:b] for _, _, a, b, _ in got) == payload
        assert all(data[p : p + 4] == b"\x1f\x43\xb6\x75" for _, _, p in matroska.cues(data))


def test_matroska_lacing():
    frames = [b"a" * 300, b"b" * 5, b"c" * 7]
    xiph = b"\x81\0\0\x02\x02\xff\x2d\x05" + b"".join(frames)
    ebml = b"\x81\0\0\x06\x02" + matroska.vint(300, 2) + (5 - 300 + 8191 | 1 << 14).to_bytes(2, "big") + b"".join(frames)
    for block in (xiph, ebml):
        assert [block[a:b] for a, b in matroska.lace(block, 0, len(block))[3]] == frames


def test_transducer_equals_the_library():
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=transducer.MODEL)
    t = transducer.transducer(transducer.MODEL)
    rng = random.Random(5)
    texts = ["", " ", "  a  b", "日本 😀 x\n\ty", "<s> </s>", "a" * 200] + ["".join(rng.choice("abcdethions  .,éñü0") for _ in range(200)) for _ in range(40)]
    for x in texts:
        assert list(memoryview(t.encode(x)).cast("I")) == lib.encode(x)
        assert t.decode(t.encode(x)) == x


def test_near_duplicates_against_brute_force(spark):
    rng = random.Random(2)
    texts = []
    for g in range(12):
        base = [f"w{rng.randrange(400)}" for _ in range(60)]
        for _ in range(5):
            copy = list(base)
            for _ in range(rng.randrange(4)):
                copy[rng.randrange(60)] = f"x{rng.randrange(10 ** 6)}"
            texts.append(" ".join(copy))
    texts += [None, "", "one", "One", "one two", *[f"shared line of some seven words here {rng.random()} {rng.random()} {rng.random()}" for _ in range(40)]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r.doc_id: r.component_id for r in neardup.near_duplicates(df, 3, 85).collect()}

    def shingles(t):
        v = (t or "").lower().split()
        return {tuple(v[i : i + 3]) for i in range(len(v) - 2)} if len(v) >= 3 else {tuple(v)} if v else set()

    sets = [shingles(t) for t in texts]
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j]):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    assert got == {i: find(i) for i in range(len(texts))}


def test_short_near_duplicates_against_brute_force(spark):
    """The pipeline's setting; a text and the same text with one word more differ by one short shingle set each."""
    rng = random.Random(7)
    texts = []
    for n in range(5, 15):
        for _ in range(6):
            base = [f"s{rng.randrange(10 ** 6)}" for _ in range(n)]
            more = [f"s{rng.randrange(10 ** 6)}" for _ in range(2)]
            texts += [" ".join(base), " ".join([*base, more[0]]) if rng.random() < 0.5 else " ".join([more[1], *base])]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r.doc_id: r.component_id for r in neardup.near_duplicates(df, 5, 80).collect()}
    sets = [{tuple(v[i : i + 5]) for i in range(len(v) - 4)} for v in (t.split() for t in texts)]
    # texts of different pairs share no word, so a link can only join the two of a pair
    want = {i: i - 1 if i % 2 and 100 * len(sets[i] & sets[i - 1]) >= 80 * len(sets[i] | sets[i - 1]) else i for i in range(len(texts))}
    assert got == want and sum(i != c and len(sets[c]) == 5 for i, c in want.items()) == 6


def test_near_duplicate_stage_against_brute_force(spark):
    """Repeated rows, rows that share an id or have none, and more than 32 documents with one line in common."""
    rng = random.Random(9)
    word = lambda: f"v{rng.randrange(10 ** 6)}"
    line = [word() for _ in range(30)]
    rows = [(1, "p q r s t u v"), (1, "k l m n o p q"), (None, "only one without an id here"), (None, "only one without an id here"), (None, "p q r s t u v"), (2, None), (3, "")]
    for i in range(10, 60):
        rows.append((i, " ".join([*line, *(word() for _ in range(rng.randrange(4, 30)))])))
    for i in range(60, 70):  # a near copy of an earlier one, one word more
        rows.append((i, f"{rows[i - 53][1]} {word()}"))
    rows += rows[7:] * 3
    df = spark.createDataFrame([(*r, "en") for r in rows], SCHEMA)
    got = sorted(((r.doc_id, r.text) for r in neardup.keep_one_of_each(spark, df, "").collect()), key=str)
    sets = {}
    for r in set(rows):
        v = (r[1] or "").split()
        sets[r] = {tuple(v[i : i + 5]) for i in range(len(v) - 4)} if len(v) >= 5 else {tuple(v)} - {()}
    group = {r: r for r in sets}

    def find(x):
        while group[x] != x:
            x = group[x]
        return x

    order = lambda r: (r[0] is None, r[0] or 0, str(r[1]))
    for a in sets:
        for b in sets:
            if a != b and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)), key=order)
                group[y] = x
    assert got == sorted({find(r) for r in sets}, key=str)


def test_shards_fit(docs, empty, spark):
    rows = sharding.shard(docs, limit=2000).collect()
    assert len(rows) == len(EDGE) and sum(r.shard_oversize for r in rows) == 1
    assert sharding.shard(empty).count() == 0
    many = spark.range(500).selectExpr("id as doc_id", "repeat('x', 100) as text")
    sizes = sharding.shard(many, limit=3000).groupBy("shard_id").sum().collect()
    assert len(sizes) >= 17


def test_extraction():
    page = "<header>Site</header><nav>Menu</nav><article><h1>T &amp; U</h1><p>a <b>b</b><p>c<div class='comments'>no</div></article><footer>f"
    assert [t for place, t in extraction.blocks(page) if place == "article"] == ["T & U", "a b", "c"]
    assert extraction.blocks(None) == [] and extraction.blocks("<script>x</scr") == []


def test_repeated_blocks_go_without_an_article(spark):
    menu = "<div>Home News About Contact Us Today Now</div>"
    rows = [(i, f"http://h.com/{i}", f"{menu}<p>{' '.join(f'u{i}x{j}' for j in range(9))}</p>") for i in range(4)]
    rows.append((9, None, None))
    got = {r.page_id: r.text for r in extraction.extract(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got[0] == " ".join(f"u0x{j}" for j in range(9)) and got[9] == ""


def test_packing(docs, empty):
    rows = packing.pack_documents(docs).collect()
    seqs = {}
    for r in rows:
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for s in seqs.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= packing.LENGTH
    assert sum(r.length for r in rows) >= 3000 and packing.pack_documents(empty).count() == 0
    null = next(r for r in rows if r.doc_id == 1)
    assert null.length == 1 and null.ids_crc32 == zlib.crc32(b"\0\0\0\0")


def test_token_ids_equal_the_tokenizers_library():
    from windowed_entailment import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    enc = packing.encoder(packing.TOKENIZER)
    rng = random.Random(4)
    special = "<|endoftext|>"
    fixed = ["", " ", "a  b", " \n x", "I'll  go\t\tnow ", "é ñ  x", "a　 b", "  lead", "x ", " ..a", "a's b's.", "日本語 한국어 𐐀ࠀ", f"a {special} b", f"a  {special}  b{special}{special} ", f" {special}", "w" * 5000]
    for x in [*fixed, *("".join(rng.choice(["a", "b", " ", "\n", "\t", ".", "'ll", "s", "1", "é", special]) for _ in range(80)) for _ in range(300))]:
        assert list(memoryview(enc.ids(x)).cast("I")) == t.encode(x, add_special_tokens=False).ids


def test_bounds_and_best_fit():
    rng = np.random.default_rng(0)
    for _ in range(20):
        sizes = rng.integers(1, 100, 200)
        bins, _, n = packing.best_fit_decreasing(sizes, 100)
        assert np.bincount(bins, sizes).max() <= 100 and packing.lower_bound(sizes, 100) <= n
    assert packing.lower_bound(np.array([51] * 7), 100) == 7
    assert packing.lower_bound(np.array([34] * 9), 100) == 5


BIG = 9007199254740993  # no DOUBLE holds it


def test_ids_stay_exact_beside_nulls(spark):
    docs = spark.createDataFrame([(BIG, "some words here"), (None, "other words"), (3, None)], "doc_id bigint, text string")
    pages = spark.createDataFrame([(BIG, "u", "<article>a</article>"), (None, None, None)], "page_id bigint, url string, html string")
    ids = lambda df: {r[0] for r in df.collect()}
    model = quality.train([], [])
    for df in (packing.pack_documents(docs), transducer.digests(docs), transducer.encode_documents(docs), matroska.describe(matroska.media_columns(docs)), neardup.near_duplicates(docs), fingerprints.fingerprint_documents(docs)):
        assert ids(df) == {BIG, None, 3}
    assert {r.row.doc_id for r in quality.scored(docs, model).collect()} == {BIG, None, 3}
    assert ids(extraction.extract(pages)) == {BIG, None}


def test_columns_with_clashing_names(spark, empty):
    names = ["score", "row", "t", "cell", "depth", "deeper", "_h", "_row", "hash", "id"]
    docs = spark.createDataFrame([(1, "a b c d e f g h", *names), (2, "a b c d e f g h", *names), (3, "", *names)], ", ".join(["doc_id bigint", "text string", *(f"{n} string" for n in names)]))
    kept = quality.scored(docs, quality.train([], [])).where("score >= 0.3").select("row.*")
    assert kept.columns == docs.columns and kept.count() == 3
    one = neardup.keep_one_of_each(spark, docs, "")
    assert one.columns == docs.columns and sorted(r.doc_id for r in one.collect()) == [1, 3]
    shards = sharding.shard(docs).collect()
    assert len(shards) == 3 and all(r.cell == "cell" and r.depth == "depth" for r in shards)
    assert neardup.keep_one_of_each(spark, empty, "").count() == 0 and quality.scored(empty, quality.train([], [])).count() == 0


def test_sample_of_labels_is_bounded_by_rows_and_characters(spark):
    docs = spark.createDataFrame([(1, f"text {i}") for i in range(50)] + [(i, "x" * 100) for i in range(2, 40)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 40)] * 2, "doc_id bigint, quality int")
    got = quality.labelled(docs, labels, "quality", 10).collect()
    assert len(got) == 10 == len({r.doc_id for r in got}) and all(zlib.crc32(str(r.doc_id).encode()) % 5 for r in got)
    assert 1 <= len(quality.labelled(docs, labels, "quality", 10, 250).collect()) <= 3
