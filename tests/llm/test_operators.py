"""Each operator against brute force on small tables with nulls, empties, repeats, ties and clashing columns."""

import hashlib
import random
import re
import zlib

import pytest
from pyspark.sql import functions as F

from gapseries.llm import bpe, decontaminate, hilbert, htmltext, language, neardup, quality, secrets, substring, tokenfile

WORDS = "the quick brown fox jumps over a lazy dog while seven wizards boil green tea under an old stone bridge near quiet water".split()


def prose(seed, n):
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + str(r.randrange(90)) for _ in range(n))


def table(spark, rows):
    """Documents with extra columns whose names the operators use inside."""
    df = spark.createDataFrame([(i, t) for i, t in rows], "doc_id bigint, text string")
    return df.withColumns({"lang": F.lit("en"), "source": F.lit("s"), "n_chars": F.length("text").cast("bigint"), "fp": F.lit(1), "n_words": F.lit("x"), "_row": F.lit(0), "hits": F.lit(2), "shard": F.lit(3), "keys": F.lit(0)})


LONG = prose(1, 400)
ROWS = [(1, LONG), (2, LONG), (3, prose(2, 80) + " " + " ".join(LONG.split()[100:170]) + "\n" + prose(3, 60)), (4, None), (5, ""), (6, " \t\n"), (7, "short text"), (7, "short text"), (8, LONG), (9, prose(4, 300)), (10, prose(4, 300).replace("fox", "cat")), (None, LONG), (11, "é" * 5 + " " + prose(5, 3000))]


@pytest.fixture(scope="module")
def docs(spark):
    return table(spark, ROWS)


@pytest.fixture(scope="module")
def none(spark):
    return table(spark, []).where("false")


def test_substring(docs, none):
    least = {}
    words = [(d, (t or "").encode().split()) for d, t in ROWS]
    for d, w in words:
        for i in range(len(w) - 49):
            if d is not None:
                g = tuple(w[i : i + 50])
                least[g] = min(d, least.get(g, d))
    expected = []
    for d, w in words:
        gone = {j for i in range(len(w) - 49) if d is not None and least[tuple(w[i : i + 50])] < d for j in range(i, i + 50)}
        expected.append((d, len(w), len(gone), hashlib.sha256(b" ".join(x for j, x in enumerate(w) if j not in gone)).hexdigest()))
    out = substring.substring_dedup(docs)
    assert sorted(map(repr, expected)) == sorted(repr(tuple(r)) for r in out.select("doc_id", "n_words", "n_removed", "kept_sha256").collect())
    spans = {r["doc_id"]: r["spans"] for r in out.collect() if r["spans"]}
    assert [(s["start"], s["end"], s["source"], s["source_start"]) for s in spans[3]] == [(80, 150, 1, 100)]
    assert substring.substring_dedup(none).count() == 0


def test_language(spark, none):
    text = {"aa": "banana cabana pajama ", "bb": "stretch strength scripts "}
    rows = [(i, (text["aa"] if i % 2 else text["bb"]) * (1 + i % 5)) for i in range(60)]
    df = spark.createDataFrame([(i, t, "aa" if i % 2 else "bb") for i, t in rows] + [(100, None, "aa"), (101, "123 !", "bb"), (102, "", None), (103, "banana cabana", None)], "doc_id bigint, text string, lang string")
    sample = language.training_sample(df)
    assert sorted(sample) == ["aa", "bb"]
    out = {r["doc_id"]: r for r in language.identify(df, sample).collect()}
    assert all(out[i]["lang_pred"] == ("aa" if i % 2 else "bb") for i, _ in rows)
    assert [out[i]["lang_pred"] for i in (100, 101, 102, 103)] == ["und", "und", "und", "aa"]
    assert all(0 <= r["score"] <= 1 for r in out.values())
    assert language.identify(none, language.training_sample(none)).count() == 0
    assert {r["lang_pred"] for r in language.identify(df, {}).collect()} == {"und"}


def test_cross_parse_counts_longest_matches():
    p = language.Parser({"x": "abcabd", "y": "zzzz"})
    s = language.symbols_of("abdabc", p.table)
    import numpy as np

    counts = p.phrases(s.astype(np.int32), np.array([0, len(s)]))[:, 0]
    assert counts[p.langs.index("x")] == 2  # abd | abc


def test_near_duplicates(docs, none):
    out = {(r["doc_id"], r["class_id"]) for r in neardup.near_duplicates(docs).collect()}
    assert out == {(1, 1), (2, 1), (3, 3), (4, 4), (5, 5), (6, 6), (7, 7), (8, 1), (9, 9), (10, 9), (None, 1), (11, 11)}
    kept = sorted(r["doc_id"] for r in neardup.keep_one(docs).where("doc_id is not null").collect())
    assert kept == [1, 3, 4, 5, 6, 7, 9, 11]
    assert neardup.near_duplicates(none).count() == 0


def test_alignment_decides_like_the_full_table():
    import numpy as np

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        return row[-1]

    r = random.Random(3)
    for _ in range(300):
        a = [r.randrange(6) for _ in range(r.randrange(1, 40))]
        b = [x if r.random() > 0.2 else r.randrange(6) for x in a if r.random() > 0.1] + [r.randrange(6) for _ in range(r.randrange(4))]
        most = r.randrange(12)
        x, y = np.array(a, np.uint32), np.array(b, np.uint32)
        assert neardup.within_band(x, y, most) == (distance(a, b) <= most)
        if len(a) and len(b):
            assert neardup._least_edits(x, y) <= distance(a, b) <= neardup._greedy_edits(x, y, 10**6)


def test_near_duplicate_chain_is_one_class(spark):
    base = prose(9, 200).split()
    rows, text = [], list(base)
    for i in range(6):
        rows.append((i, " ".join(text)))
        for k in range(i * 30, i * 30 + 25):
            text[k] = f"new{i}x{k}"
    out = {r["doc_id"]: r["class_id"] for r in neardup.near_duplicates(table(spark, rows)).collect()}
    assert set(out.values()) == {0}


def classes_of_all_pairs(rows):
    """Class of every id by aligning every pair of texts that agrees in a key; and those pairs' links."""
    import pyarrow as pa

    words, first = neardup.words_of(pa.array([t for _, t in rows]))
    keys = neardup.sketches(words, first)[1]
    codes = [(words[a:b] >> neardup.U64(32)).astype("<u4").tobytes() for a, b in zip(first[:-1], first[1:])]
    links = [(i, j) for i in range(len(rows)) for j in range(i) if (keys[i] == keys[j]).any() and neardup.linked(codes[i], codes[j])]
    least = {i: i for i, _ in rows}
    for _ in rows:
        for i, j in links:
            least[rows[i][0]] = least[rows[j][0]] = min(least[rows[i][0]], least[rows[j][0]])
    return least, links


def test_near_duplicates_of_scattered_edits_are_aligned(spark):
    r = random.Random(5)
    rows = []
    for i in range(60):
        words = [f"w{r.randrange(5000)}" for _ in range(300 if i % 3 else 20)]
        rows.append((2 * i, " ".join(words)))
        for k in r.sample(range(len(words)), len(words) * 17 // 100):
            words[k] = f"x{i}y{k}"
        rows.append((2 * i + 1, " ".join(words)))
    expected, links = classes_of_all_pairs(rows)
    assert len(links) > 20
    assert {r["doc_id"]: r["class_id"] for r in neardup.near_duplicates(table(spark, rows)).collect()} == expected


def test_near_duplicates_beside_an_unlike_pivot_are_found(spark):
    r = random.Random(8)
    words = lambda n: [f"w{r.randrange(5000)}" for _ in range(n)]
    passage, rows = words(70), []
    for i in range(60):
        text = passage + words(50)
        for j in range(3):
            rows.append((3 * i + j, " ".join(text)))
            for k in r.sample(range(70, 120), 20):
                text[k] = f"x{i}y{j}z{k}"
    expected, links = classes_of_all_pairs(rows)
    assert len(links) > 100
    assert {r["doc_id"]: r["class_id"] for r in neardup.near_duplicates(table(spark, rows)).collect()} == expected
    one = neardup.BLOCK
    try:
        neardup.BLOCK = 16
        assert {r["doc_id"]: r["class_id"] for r in neardup.near_duplicates(table(spark, rows)).collect()} == expected
    finally:
        neardup.BLOCK = one


def test_bag_bound_keeps_every_link():
    import numpy as np

    r = np.random.default_rng(2)
    for n in (3, 40, 500, 530, 2100):
        for share in (0.05, 0.15, 0.19, 0.3, 0.6):
            a = r.integers(0, 1 << 62, n).astype(np.uint64) if share != 0.15 else np.full(n, 1 << 40, np.uint64)
            b = np.delete(a, r.choice(n, int(share * n / 2), replace=False))
            b[r.choice(len(b), int(share * n / 2), replace=False)] = 7
            x, y = ((w >> neardup.U64(32)).astype("<u4").tobytes() for w in (a, b))
            near = bool(neardup.may_link([len(a)], [neardup.bag(a)], [len(b)], [neardup.bag(b)], neardup.SIMILARITY)[0])
            assert near or not neardup.linked(x, y)
            assert near == (share < 0.25) or n == 3


def test_quality(docs, none):
    out = [r for r in quality.judge(docs, with_text=True).collect()]
    assert len(out) == len(ROWS)
    for r, (d, t) in zip(out, ROWS):
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        five = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        covered = {j for i, g in enumerate(five) if five.count(g) > 1 for j in range(i, i + 5)} if len(w) < 1000 else None
        assert (r["n_words"], r["word_chars"]) == (len(w), sum(map(len, w)))
        if covered is not None:
            assert r["n_repeat_words"] == len(covered)
            assert r["base_failed"] == (len(w) < 10 or 100 * len(covered) > 20 * len(w))
        assert r["n_symbols"] == len(re.findall(r"[#*$%&|<>]", t or ""))
    text = "Home | About | News | Contact\n" + "A plain sentence with many words in a row that says one thing.\n" * 3 + "Copyright 2020 all rights reserved\n\n \nA plain sentence with many words in a row that says one thing."
    assert quality.repeated_lines(text) == 3
    clean, dropped, lost, total = quality.clean_lines(text)
    assert "Home" not in clean and "Copyright" not in clean and dropped == 4
    assert quality.judge(none).count() == 0


def test_quality_counts_boilerplate_and_navigation(spark):
    plain = "One ordinary sentence here has about ten words in it."
    notices = "We use cookies on this site\nLog in to go on\nSubscribe to our newsletter today\nCopyright 2020 all rights reserved\n"
    rows = [(1, notices + plain), (2, "Home\n\nAbout us\nContact\n" + plain), (3, "Home About News Contact\n" + plain), (4, "Licensed under a free licence\n" + plain), (5, "A title\nby someone\n" + plain)]
    out = {r["doc_id"]: r for r in quality.judge(table(spark, rows), with_text=True).collect()}
    assert not out[1]["kept"] and out[1]["lost_share"] > 0.5
    assert out[2]["clean_text"] == out[3]["clean_text"] == plain and out[2]["lost_share"] > 0.2
    assert out[4]["kept"] and out[4]["lost_share"] == 0 and out[5]["n_lines_dropped"] == 0


def test_decontamination(spark, docs, none):
    item = " ".join(LONG.split()[20:35])
    bench = spark.createDataFrame([(1, item.upper() + "!"), (2, "short text"), (3, None), (4, "?!"), (2, "short text"), (None, "boil")], "item_id bigint, text string")
    out = decontaminate.decontaminate(docs, bench, ("doc_id",))
    got = {r["doc_id"]: r for r in out.collect()}
    assert got[1]["n_hit"] >= 15 and "1" in got[1]["items"]
    assert got[7]["items"] == ["2"] and got[7]["n_hit"] == 2
    assert got[4]["n_words"] == got[4]["n_hit"] == 0
    text = LONG
    for a, b in zip(got[1]["spans"][::2], got[1]["spans"][1::2]):
        assert text[a:b].split()[0] == text[a:b].split(" ")[0]
    split = {r["doc_id"]: (r["n_hit"], r["items"]) for r in decontaminate.decontaminate(docs, bench, ("doc_id",), block_bytes=40).collect()}
    assert split == {k: (r["n_hit"], r["items"]) for k, r in got.items()}
    assert decontaminate.decontaminate(none, bench, ("doc_id",)).count() == 0
    assert decontaminate.decontaminate(docs, bench.where("false"), ("doc_id",)).where("n_hit > 0").count() == 0


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body><nav><ul><li><a href=/a>A</a><li>B</ul></nav>
<div class="cookie-notice">We use cookies</div><aside>Side</aside><form>Name <input></form><article><h1>Head &amp; more</h1><p>One <b>two</b>&nbsp;three<br>four<p>Five
 six</p><div class=ad>Buy</div><p>%s</p><p>Follow us everywhere</p></article><section id="comments"><p>Nice!</p></section><footer>&copy; x</footer>"""


def test_html(spark):
    rows = [(i, f"http://a.example/{i}", PAGE % f"Story {i} goes on") for i in range(12)] + [(20, None, None), (21, "x", ""), (21, "x", ""), (22, "http://b.example/", "<p>Only text here < 5 &lt;")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("host", F.lit(1))
    out = {r["page_id"]: r for r in htmltext.extract(pages).collect()}
    assert out[3]["text"] == "Story 3 goes on"  # what all pages of the host share is template
    alone = htmltext.content(htmltext.parse(PAGE % "x y"), set())
    assert alone == "Head & more\nOne two three four\nFive six\nx y\nFollow us everywhere"
    assert out[20]["text"] == out[21]["text"] == "" and out[22]["text"] == "Only text here < 5 <"
    assert htmltext.extract(pages.where("false")).count() == 0


def test_html_of_small_hosts_and_split_stories(spark):
    page = "<body><div>All offers end soon</div><div><p>Story %s runs over a good number of words</p><p>and has a second part %s</p></div></body>"
    rows = [(i, f"http://s.example/{i}", page % (i, i)) for i in range(3)]
    out = {r["page_id"]: r["text"] for r in htmltext.extract(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert all("offers" not in out[i] and f"second part {i}" in out[i] for i in range(3))
    two = "<body><article><p>First part of it.</p></article><article><p>The second part is longer.</p></article></body>"
    assert htmltext.content(htmltext.parse(two), set()) == "First part of it.\nThe second part is longer."


def test_tree_matching_is_maximal():
    a = htmltext.nodes(["0 body ", "1 p ", "2 # 1", "1 p ", "2 # 2", "1 ul ", "2 li ", "3 # 3"])
    b = htmltext.nodes(["0 body ", "1 p ", "2 # 1", "1 ul ", "2 li ", "3 # 3", "2 li ", "3 # 4"])
    assert htmltext.match(a, b, {}) == 8 - 1  # root, body, one p with text, ul, li with text
    assert len(htmltext.aligned(a, b)) == 2


@pytest.mark.parametrize("weight", [None, "size"])
def test_hilbert_sharding(spark, docs, none, weight):
    df = docs.withColumn("size", F.length(F.coalesce("text", F.lit(""))) + 8)
    out = hilbert.shard_rows(df, ["lang", "source", "size", "doc_id"], [F.col("doc_id"), F.col("size")], F.col("size") if weight else None, shards=4, bits=3).collect()
    shards = {}
    for r in out:
        shards.setdefault(r["shard"], []).append(r["slot"])
    assert len(out) == len(ROWS) and all(sorted(v) == list(range(len(v))) for v in shards.values())
    if not weight:
        assert max(map(len, shards.values())) - min(map(len, shards.values())) <= 1
    assert hilbert.shard_rows(none.withColumn("size", F.lit(1)), ["size", "doc_id"], [F.col("doc_id")]).count() == 0


def test_hilbert_curve_visits_neighbours(spark):
    cells = spark.range(4096).select(F.expr("cast(id % 16 as int)").alias("a"), F.expr("cast(id div 16 % 16 as int)").alias("b"), F.expr("cast(id div 256 as int)").alias("c"))
    path = cells.select("a", "b", "c", hilbert.hilbert_index([F.col("a"), F.col("b"), F.col("c")], 4).alias("h")).orderBy("h").collect()
    assert [r["h"] for r in path] == list(range(4096))
    assert all(abs(x["a"] - y["a"]) + abs(x["b"] - y["b"]) + abs(x["c"] - y["c"]) == 1 for x, y in zip(path, path[1:]))


def test_secrets(spark, none):
    key = "AKIA" + "Q7ZX" * 5
    text = f'é password: "hunter22" and api_key={"aZ3+" * 4} {key} token=abc {"0af" * 9} Xk9vQ2LmZ7pR4tWy8BnC3d the-quick-brown-fox-jumps 123e4567-e89b-12d3-a456-426614174000'
    df = spark.createDataFrame([(1, text), (2, None), (3, ""), (3, "")], "doc_id bigint, text string")
    out = {r["doc_id"]: r for r in secrets.find_secrets(df).collect()}
    assert (out[1]["n_assign"], out[1]["n_access"], out[1]["n_hex"]) == (2, 1, 1)
    found = {s.split(":")[0]: text[int(s.split(":")[1]) : int(s.split(":")[2])] for s in out[1]["spans"].split(",")}
    assert found["access"] == key and found["random"] == "Xk9vQ2LmZ7pR4tWy8BnC3d"
    assert out[2]["spans"] == out[3]["spans"] == ""
    clean = {r["doc_id"]: r["text"] for r in secrets.redact(df, ("doc_id",)).collect()}
    assert "hunter22" not in clean[1] and "123e4567" in clean[1] and clean[2] is None
    assert secrets.find_secrets(none).count() == 0


ODD = [None, "", "  ", "<|endoftext|> a<|startoftext|>b <|x", "\x1c a\x1d!\x85b​", "İstanbul ΣΑΣ", "é Å ﬁ", "it's we'RE 'll", "日本語 ٣ ½", LONG]


def test_bpe_and_token_files(spark, none):
    from gapseries import _tokenizer_assets
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    expected = {i: lib.encode(t or "", add_special_tokens=False).ids for i, t in enumerate(ODD)}
    df = table(spark, list(enumerate(ODD)))
    for r in bpe.encode_decode(df, with_ids=True).collect():
        ids = expected[r["doc_id"]]
        assert r["ids"] == ids
        assert r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    start = 0
    for r in sorted(tokenfile.read_token_files(tokenfile.write_token_files(df)).collect()):
        ids = expected[r["doc_id"]] + [1]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (start, len(ids), zlib.crc32(b"".join(i.to_bytes(4, "little") for i in ids)))
        start += len(ids)
    assert bpe.encode_decode(none).count() == 0
    assert tokenfile.read_token_files(tokenfile.write_token_files(none)).count() == 0


def test_blocks_round_trip():
    import io

    import numpy as np

    r = np.random.default_rng(1)
    docs = [r.integers(0, top, n, dtype=np.uint32) for top, n in ((1, 5), (49408, 3000), (2**32 - 1, 2000), (300, 0), (70000, 1024))]
    docs[1][::50] = 2**31
    out = io.BytesIO()
    w = tokenfile.TokenFileWriter(out)
    for k, d in enumerate(docs):
        w.add(None if k == 0 else k, d)
    w.close()
    read = tokenfile.TokenFileReader(out)
    assert [x[0] for x in read.documents()] == [None, 1, 2, 3, 4]
    assert all(np.array_equal(x[2], d) for x, d in zip(read.documents(), docs))
    assert all(np.array_equal(read.document(k), d) for k, d in enumerate(docs))


def test_pipeline(spark, sf):
    import corpus_pipeline as cp

    out = cp.run(spark, sf)
    docs = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    kept = {r["doc_id"]: r for r in out.collect()}
    classes = {r["doc_id"]: r["class_id"] for r in neardup.near_duplicates(spark.read.parquet(f"{sf}/documents.parquet")).collect()}
    assert 0.5 * len(docs) < len(kept) < len(docs)
    assert len({classes[d] for d in kept}) == len(kept)
    rows = spark.read.parquet(f"{sf}/documents.parquet")
    leaks = {r["doc_id"] for r in decontaminate.decontaminate(rows, spark.read.parquet(f"{sf}/benchmark.parquet")).where("n_hit > 0").collect()}
    assert leaks and not leaks & set(kept)
    enc = bpe.encoder(bpe.vocabulary_path())
    found = {r["doc_id"]: r["spans"] for r in secrets.find_secrets(rows).collect()}
    for d, r in kept.items():
        text = secrets.redacted(docs[d]["text"], found[d]) if found[d] else docs[d]["text"]
        assert r["ids"] == enc.ids(text)


def matched_by_brute_force(a, b):
    if a.label != b.label:
        return 0
    m = [[0] * (len(b.children) + 1) for _ in range(len(a.children) + 1)]
    for i, x in enumerate(a.children):
        for j, y in enumerate(b.children):
            m[i + 1][j + 1] = max(m[i][j + 1], m[i + 1][j], m[i][j] + matched_by_brute_force(x, y))
    return 1 + m[-1][-1]


def test_tree_matching_equals_brute_force_and_bears_deep_and_wide_pages():
    r = random.Random(4)

    def tree(depth=0):
        out = []
        for _ in range(r.randrange(5)):
            if depth > 2 or r.random() < 0.4:
                out.append(f"{depth} # {r.randrange(3)}")
            else:
                out += [f"{depth} {r.choice(['p', 'div'])} ", *tree(depth + 1)]
        return out

    for _ in range(500):
        a, b = htmltext.nodes(tree()), htmltext.nodes(tree())
        assert htmltext.match(a, b) == matched_by_brute_force(a, b)
    skeleton = lambda page: htmltext.nodes(htmltext.skeleton(htmltext.parse(page)))
    deep = "<div>" * 5000 + "<p>x %d</p>" + "</div>" * 5000
    assert htmltext.aligned(skeleton(deep % 1), skeleton(deep % 2)) == [(0, 0, False)]
    wide = lambda k: "<body><p>Menu</p>" + "".join(f"<p>{k} {i}</p>" for i in range(20_000)) + "<p>End</p></body>"
    pairs = htmltext.aligned(skeleton(wide(1)), skeleton(wide(2)))
    assert len(pairs) == 20_002 and sum(same for *_, same in pairs) == 2


def test_letters_of_every_script_count(spark):
    han = [chr(0x4E00 + i) for i in range(400)]
    kana = [chr(0x3041 + i) for i in range(80)]
    r = random.Random(2)
    text = lambda letters, n: "".join(r.choice(letters) for _ in range(n))
    phrases = {"zh": [text(han, 6) for _ in range(40)], "ja": [text(han, 2) + text(kana, 6) for _ in range(40)], "el": ["καλημέρα κόσμε", "τι κάνεις σήμερα", "ωραία μέρα"], "en": ["good morning world", "how are you today", "a fine day"]}
    rows = [(k * 100 + i, " ".join(r.choice(p) for _ in range(30 if i else 4000)), lang) for k, (lang, p) in enumerate(phrases.items()) for i in range(30)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    out = language.identify(df, language.training_sample(df), ("doc_id", "lang")).collect()
    assert all(x["lang"] == x["lang_pred"] for x in out)


def test_spans_of_many_hits_are_code_points():
    text = "é key1 " * 3
    raw = text.encode()
    spans = [(m.start(), 0, m.end()) for m in re.finditer(rb"key1", raw)]
    assert [text[a:b] for a, _, b in secrets.in_code_points(raw, spans)] == ["key1"] * 3


def test_strings_with_a_common_beginning_are_told_apart(spark):
    df = spark.createDataFrame([(i, f"https://www.example.org/{i:04d}", 9) for i in range(200)], "doc_id bigint, url string, slot int")
    cells = df.select(hilbert.quantised(df, ["url"], 3)[0].alias("c")).distinct().count()
    out = hilbert.shard_rows(df, ["url", "doc_id"], [F.col("doc_id")], shards=4, bits=3)
    assert cells == 8 and sorted(r["slot"] for r in out.collect()) == sorted(list(range(50)) * 4)


def test_band_decides_like_the_full_table_on_longer_texts():
    import numpy as np

    r = random.Random(6)
    for _ in range(40):
        a = [r.randrange(30) for _ in range(r.randrange(60, 160))]
        b = [x for x in a if r.random() > 0.08]
        for k in r.sample(range(len(b)), len(b) // 10):
            b[k] = 99
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        for most in (row[-1] - 1, row[-1], row[-1] + 3):
            x, y = np.array(a, np.uint32), np.array(b, np.uint32)
            assert (neardup._band_edits(x, y, most) <= most) == (row[-1] <= most) == neardup.within_band(x, y, most)


def test_tree_matching_of_long_lists_is_maximal():
    r = random.Random(5)
    rows = lambda: [line for _ in range(130) for line in (f"1 {r.choice('pq')} ", f"2 {r.choice('xy')} ", f"3 # {r.randrange(9)}")]
    one, two = ["0 body ", *rows()], ["0 body ", *rows()]
    kinds = lambda lines: [(lines[k], lines[k + 1].replace("2 ", "", 1)) for k in range(1, len(lines), 3)]
    x, y = kinds(one), kinds(two)
    best = [[0] * (len(y) + 1) for _ in range(len(x) + 1)]
    for i in range(len(x)):
        for j in range(len(y)):
            w = 0 if x[i][0] != y[j][0] else 1 if x[i][1] != y[j][1] else 3
            best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + w)
    a, b = htmltext.nodes(one), htmltext.nodes(two)
    assert len(x) * len(y) > 10_000
    assert htmltext.match(a, b) == 2 + best[-1][-1]
    pairs = htmltext.aligned(a, b)
    # the pairs of leaves are those of a matching of that size: in order, and three nodes each with its labels
    assert sorted(pairs) == sorted(pairs, key=lambda p: p[1]) and all(x[i] == y[j] for i, j, _ in pairs)


def test_pairs_of_a_family_are_looked_at_once_a_node(spark, monkeypatch):
    base = prose(61, 300).split()
    rows = [(i, " ".join(w if k != 7 * i else f"new{i}" for k, w in enumerate(base))) for i in range(40)]
    seen, plain = [], neardup.agreeing
    monkeypatch.setattr(neardup, "agreeing", lambda edges, nodes, s: (seen.append(edges.count()), plain(edges, nodes, s))[1])
    out = neardup.near_duplicates(table(spark, rows)).collect()
    assert {r["class_id"] for r in out} == {0}
    assert sum(seen) <= len(rows)


def test_dropped_ids_are_sent_instead_of_texts(spark):
    docs = spark.createDataFrame([(1, LONG), (2, LONG), (3, prose(2, 80)), (None, "alone")], "doc_id bigint, text string")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        kept = neardup.keep_one(docs)
        plan = kept._jdf.queryExecution().executedPlan().toString()
        assert sorted((r["doc_id"] for r in kept.collect()), key=str) == [1, 3, None]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert any("BroadcastHashJoin" in line and "LeftAnti" in line for line in plan.splitlines())


def test_ids_of_repeated_rows_are_sent_instead_of_texts(spark):
    docs = spark.createDataFrame([(1, LONG), (2, LONG), (3, prose(2, 80)), (7, "short text"), (7, "short text"), (7, prose(4, 90)), (None, "alone")], "doc_id bigint, text string")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        kept = neardup.keep_one(docs)
        plan = kept._jdf.queryExecution().executedPlan().toString()
        found = sorted(((r["doc_id"], r["text"]) for r in kept.collect()), key=str)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert found == sorted([(1, LONG), (3, prose(2, 80)), (7, "short text"), (7, prose(4, 90)), (None, "alone")], key=str)
    assert "SortMergeJoin" not in plan and any("BroadcastHashJoin" in line and "LeftSemi" in line for line in plan.splitlines())


def test_batches_of_a_stage_hold_few_texts(spark):
    import corpus_pipeline

    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    docs = table(spark, [(i, f"text {i}") for i in range(3000)]).coalesce(1)
    try:
        spark.conf.set(name, "10000")
        corpus_pipeline.secret_stage(spark, docs, None)
        sizes = docs.select("doc_id").mapInArrow(lambda batches: (b.slice(0, 1).set_column(0, "doc_id", [b.num_rows]) for b in batches), "doc_id bigint")
        assert max(r["doc_id"] for r in sizes.collect()) <= 1000
    finally:
        spark.conf.set(name, before)
