"""Each text operator against a plain version on small tables with nulls, empty and long texts, ties and repeated rows."""

import collections
import hashlib
import math
import random
import re
import zlib

import pytest

pytest.importorskip("eventfacets.llm.queries")
from pyspark.sql import functions as F  # noqa: E402

WORD = re.compile("[^\x20\x09-\x0d]+")
PASSAGE = " ".join(f"p{i}" for i in range(60))


def rows():
    rng = random.Random(5)
    vocabulary = [f"w{i}" for i in range(300)] + ["it's", "naïve", "日本", "A.B", "don't!", "x#$%", "|"]
    text = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    out = [(i, text(rng.randint(1, 120)), rng.choice(["a", "b", "c", None])) for i in range(60)]
    out += [(60, None, "a"), (61, "", "b"), (62, " \t\n", "b"), (63, "one", None), (64, "in " * 80, "c"), (65, text(20) + "\n" + PASSAGE + " tail", "a"), (66, PASSAGE + "\n" + text(9), "b")]
    out += [(67, out[3][1], "a"), (68, out[3][1].upper(), "c"), (69, text(9000), "a"), (70, out[5][1], "z"), (70, out[5][1], "z"), (None, text(30), "b"), (None, None, None)]
    out += [(71, "l1 a b\nl2 c d\nl1 a b\nl1 a b\n\n \n", "a"), (72, "word,word\x0bnext\x0cpage\rend\x85nbsp\xa0x", "b")]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    r = rows()
    return spark.createDataFrame([(i, t, s, len(t or ""), i) for i, t, s in r], "doc_id long, text string, source string, n_words int, fp long").repartition(5)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, source string")


def words(t):
    return WORD.findall(t or "")


def same(got, want):
    assert sorted(map(repr, got)) == sorted(map(repr, want))


# -- 1 -----------------------------------------------------------------------------------------------------------------


def base_measures(t):
    w, t = words(t), t or ""
    at = collections.defaultdict(list)
    for i in range(len(w) - 4):
        at[tuple(w[i : i + 5])].append(i)
    hit = {i + k for v in at.values() if len(v) > 1 for i in v for k in range(5)}
    lines = [x for x in t.split("\n") if words(x)]
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(hit)


def test_quality_ledger(docs, empty):
    from eventfacets.llm import quality

    led = quality.ledger(docs)
    got = [tuple(r) for r in led.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", F.col("fail_bits").bitwiseAND(F.lit(3))).collect()]
    want = []
    for i, t, _ in rows():
        n, chars, symbols, dup, rep = m = base_measures(t)
        want.append((i, *m, (n < 10) + 2 * (100 * rep > 20 * n)))
    same(got, want)
    assert quality.ledger(empty).count() == 0


def test_quality_policy_and_ablation(docs):
    from eventfacets.llm import quality

    led = quality.ledger(docs)
    policy = quality.POLICIES["v1"]
    bits = [r.fail_bits for r in led.select("fail_bits").collect()]
    out = {r.rule: r for r in quality.ablation(led, policy).collect()}
    for rule in (r for r in quality.RULES if policy.mask >> r.bit & 1):
        b = 1 << rule.bit
        assert out[rule.name].n_failed == sum(bool(x & b) for x in bits)
        assert out[rule.name].n_only_this == sum(x & policy.mask == b for x in bits)
        assert out[rule.name].n_kept_without == sum(not x & policy.mask & ~b for x in bits)
    kept = quality.keep_documents(docs, policy)
    assert kept.columns == docs.columns and kept.count() == sum(not x & policy.mask for x in bits)


# -- 2 -----------------------------------------------------------------------------------------------------------------


def test_targets(spark):
    from eventfacets.llm.mixing import targets

    got = {r.source: r.target for r in targets(spark.createDataFrame([("a", 100), ("b", 1000), ("c", 10), ("d", 300), (None, 7)], "source string, source_size long")).collect()}
    size, weight = {"a": 100, "b": 1000, "c": 10, "d": 300, None: 7}, {"a": 5, "b": 2, "c": 1, "d": 5, None: 2}
    left, open_, want = 1.5 * 1417, set(size), {}
    while True:  # share by weight, stop what is above its limit, share the rest again
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = {s for s in open_ if share[s] > 2 * size[s]}
        if not over:
            want.update(share)
            break
        for s in over:
            want[s] = 2.0 * size[s]
            left -= want[s]
        open_ -= over
    assert got == pytest.approx(want) and sum(got.values()) == pytest.approx(1.5 * 1417)


def test_mix(docs, empty):
    from eventfacets.llm import mixing

    got = mixing.mix(docs).collect()
    again = mixing.mix(docs.repartition(3)).collect()
    same([tuple(r) for r in got], [tuple(r) for r in again])
    assert len(got) == len(rows())
    by = collections.defaultdict(lambda: [0, 0, 0.0])
    largest = max(r.size for r in got)
    sources = {(i, t): s for i, t, s in rows()}
    for r in got:
        assert r.taken <= 2 * r.size
        by[r.source_size][0] += r.taken
        by[r.source_size][2] = r.target
    for _, (taken, _, target) in by.items():
        assert abs(taken - target) <= largest
    assert len(sources) and mixing.mix(empty).count() == 0
    out = mixing.mixed_documents(docs)
    assert out.columns == docs.columns
    times = collections.Counter((r.doc_id, r.text) for r in out.collect())
    for r in got:
        text = [t for i, t, _ in rows() if i == r.doc_id and len(words(t)) == r.size]
        if r.size and r.doc_id not in (70, None):
            assert times[r.doc_id, text[0]] == r.taken // r.size


def test_mix_of_many_sources(docs, monkeypatch):
    """The joins by salted keys, for more sources than are broadcast, decide alike."""
    from eventfacets.llm import mixing

    few = [tuple(r) for r in mixing.mix(docs).collect()]
    monkeypatch.setattr(mixing, "BROADCAST_SOURCES", -1)
    same([tuple(r) for r in mixing.mix(docs).collect()], few)


def test_rows_of_one_id_are_mixed_one_by_one(spark, monkeypatch):
    """A third of the rows alike, all ids null: each source comes near its target, on any partitioning and with numbers in chunks."""
    from eventfacets.llm import mixing

    df = spark.createDataFrame([(None, "a b c d e" if i % 3 else f"w{i} b c d e", s, i % 2) for s in "xyz" for i in range(400)], "doc_id long, text string, source string, size int")
    got = mixing.mix(df).collect()
    by = collections.defaultdict(int)
    for r in got:
        by[r.target] += r.taken
    assert len(got) == 1200 and all(abs(taken - target) <= 5 for target, taken in by.items())
    monkeypatch.setattr(mixing, "CHUNK", 16)
    same([tuple(r) for r in mixing.mix(df.repartition(7)).collect()], [tuple(r) for r in got])
    out = mixing.mixed_documents(df)
    assert out.columns == df.columns and out.count() == sum(r.taken // 5 for r in got)
    assert sorted(5 * r["count"] for r in out.groupBy("source").count().collect()) == sorted(by.values())


def test_nested_thresholds(spark):
    """A larger budget takes all that a smaller one takes."""
    from eventfacets.llm import mixing

    rows_ = spark.range(500).select(F.lit("s").alias("source"), (F.col("id") % 7 + 1).alias("size"), mixing.place(F.col("id"), seed=42).alias("place"))
    sizes = []
    for budget in (10.0, 200.0, 1500.0):
        limit = mixing.thresholds(rows_, spark.createDataFrame([("s", budget)], "source string, budget double"), 1).first().limit
        sizes.append((limit, rows_.where(F.col("place") < limit).agg(F.sum("size")).first()[0]))
        assert abs(sizes[-1][1] - budget) <= 7
    assert sizes == sorted(sizes)


# -- 3 -----------------------------------------------------------------------------------------------------------------


def strip(all_words, width=35):
    at = collections.Counter(tuple(w[i : i + width]) for w in all_words for i in range(len(w) - width + 1))
    out = []
    for w in all_words:
        gone = {i + k for i in range(len(w) - width + 1) if at[tuple(w[i : i + width])] > 1 for k in range(width)}
        out.append([x for i, x in enumerate(w) if i not in gone])
    return out


def test_substring(docs, empty):
    from eventfacets.llm import substring

    all_words = [words(t) for _, t, _ in rows()]
    want = [(i, len(w), len(w) - len(k), hashlib.sha256(" ".join(k).encode()).hexdigest()) for (i, _, _), w, k in zip(rows(), all_words, strip(all_words))]
    got = substring.remove_repeats(docs).select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256)).collect()
    same([tuple(r) for r in got], want)
    assert sum(x[2] for x in want) > 300 and substring.remove_repeats(empty).count() == 0


def test_substring_overlaps(spark):
    """Shared passages with different surroundings, self-overlap, and windows that differ by one word."""
    from eventfacets.llm import substring

    rng = random.Random(3)
    fresh = lambda n: [f"u{rng.randrange(10**9)}" for _ in range(n)]
    core = fresh(50)
    texts = [fresh(rng.randint(0, 40)) + core[a:b] + fresh(rng.randint(0, 40)) for a, b in ((0, 50), (3, 50), (0, 36), (10, 45), (0, 34), (15, 50)) for _ in range(4)]
    texts += [["in"] * 36, ["a", "b"] * 30, fresh(35), core[:20] + ["x"] + core[21:]]
    df = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string").repartition(4)
    got = {r.doc_id: r.kept_text for r in substring.remove_repeats(df).collect()}
    assert got == {i: " ".join(k) for i, k in enumerate(strip(texts))}


def test_sketch_loses_nothing(spark, docs, monkeypatch):
    """Estimates only grow: every anchor that occurs twice passes, however few the cells, in one range or many, sent or looked up."""
    import numpy as np

    from eventfacets.llm import substring

    grams = collections.Counter()
    for _, t, _ in rows():
        if found := substring.anchors(t):
            grams.update(found[2][found[1][substring._run_starts(found[1])]].tolist())
    plain = sorted(map(tuple, substring.remove_repeats(docs).collect()), key=repr)
    twice = np.array([g for g, n in grams.items() if n > 1], np.uint64)
    assert len(twice)
    monkeypatch.setattr(substring, "FLUSH", 50)
    for range_bits, bits in ((21, 6), (6, 12)):
        monkeypatch.setattr(substring, "RANGE_BITS", range_bits)
        layout = substring.Layout(bits)
        passes = substring._known(substring.sketch(docs, bits), layout)
        assert passes(twice).all()
    assert passes(np.array(list(grams), np.uint64)).mean() < 1
    monkeypatch.setattr(substring, "RANGE_BITS", 8)
    monkeypatch.setattr(substring, "MOST_SENT", 0)
    assert sorted(map(tuple, substring.remove_repeats(docs).collect()), key=repr) == plain


def test_sketch_share_at_full_load():
    """The least number of cells for a corpus lets some 3% of once-only anchors through; ranges keep that load at any size."""
    import numpy as np

    from eventfacets.llm import substring

    layout = substring.Layout(18)
    h = np.random.default_rng(1).integers(0, 2**64, (16 << 18) // 87, dtype=np.uint64)  # 2**18 cells are for 16 * 2**18 characters at most
    seen = np.stack([np.bincount(layout.cell(h, row), minlength=layout.cells) >= 2 for row in range(2)])
    assert substring._passes(np.packbits(seen, axis=1), layout, h).mean() < 0.05


# -- 4 and 10 ----------------------------------------------------------------------------------------------------------

HARD = ["it's we'll they've I'm he'd don't 'tis ''s 'sx 're're 'r 'v 'l 'll", "a  b   c\n\n d \t e", " x", "x ", "   ", "\n", "'", "a'", " 's", "<|endoftext|>", "a<|endoftext|> b<|endoftext|>", "日本語 ٣٤ ½ ﬁ́ x y z", "a" * 3000, "ab " * 2000, " " * 700 + "x", "'" * 99, "\x00 nul \x00\x00", "é \U0001f600‍"]


def random_texts():
    rng = random.Random(9)
    parts = ["'", "s", "t", "re", "ve", "ll", "d", "m", " ", "  ", "\n", "\t", "a", "Z", "é", "1", "٣", "!", "日", "\U0001f600", "\x00", "́", " the", "<|endoftext|>"]
    return HARD + ["".join(rng.choice(parts) for _ in range(rng.randint(0, 30))) for _ in range(3000)] + [None, ""]


def library_ids(texts):
    from tokenizers import Tokenizer

    from eventfacets.llm.tokencount import public_path

    return [e.ids for e in Tokenizer.from_file(public_path()).encode_batch([t or "" for t in texts], add_special_tokens=False)]


def test_token_counts_equal_library(docs, empty):
    from eventfacets.llm import pretokens
    from eventfacets.llm.tokencount import count_tokens, public_path, token_counts

    texts = random_texts()
    want = [len(x) for x in library_ids(texts)]
    assert token_counts(texts, public_path()).tolist() == want
    old, pretokens.CHUNK = pretokens.CHUNK, 3  # where chunks are cut changes nothing
    try:
        assert token_counts(texts[:500], public_path()).tolist() == want[:500]
    finally:
        pretokens.CHUNK = old
    got = {(r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in count_tokens(docs).collect()}
    assert got == {(i, len((t or "").encode()), len(x), len(x) > 1024) for (i, t, _), x in zip(rows(), library_ids([t for _, t, _ in rows()]))}
    assert count_tokens(empty).count() == 0


def test_token_id_files(docs, empty):
    from eventfacets.llm.tokenids import piece_ids, public_path, token_ids

    texts = random_texts()
    assert [x.tolist() for x in piece_ids(public_path()).encode(texts)] == [[*x, 2] for x in library_ids(texts)]
    got = sorted(token_ids(docs).collect(), key=lambda r: r.start)
    assert [r.doc_id is not None for r in got] == sorted(r.doc_id is not None for r in got)
    ids = [r.doc_id for r in got if r.doc_id is not None]
    assert ids == sorted(ids) and len(got) == len(rows())
    at = 0
    for r in got:
        assert r.start == at
        at += r.n_tokens
    crc = lambda t: zlib.crc32(b"".join(i.to_bytes(4, "little") for i in [*library_ids([t])[0], 2]))
    assert sorted((r.doc_id or -1, r.ids_crc32) for r in got) == sorted((i or -1, crc(t)) for i, t, _ in rows())
    assert token_ids(empty).count() == 0


def test_token_ids_of_text_ids(spark):
    from eventfacets.llm.tokenids import token_ids

    df = spark.createDataFrame([(f"d{i:03d}", "a b c " * i) for i in range(40)], "doc_id string, text string").repartition(3)
    got = sorted(token_ids(df).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in got] == [f"d{i:03d}" for i in range(40)] and got[0].n_tokens == 1


def test_token_ids_of_one_hot_id_and_of_many_partitions(spark, monkeypatch):
    from eventfacets.llm import tokenids

    df = spark.createDataFrame([(i if i < 20 else 7, f"text {i} " * (i % 5), i) for i in range(60)], "doc_id long, text string, start long").repartition(3)
    want = sorted(len(library_ids([f"text {i} " * (i % 5)])[0]) + 1 for i in range(60))
    plain = tokenids.by_ranges
    for most in (1024, 1):
        monkeypatch.setattr(tokenids, "by_ranges", lambda d, most=most: plain(d, most))
        got = sorted(tokenids.token_ids(df).collect(), key=lambda r: r.start)
        assert [r.doc_id for r in got] == sorted([*range(20), *[7] * 40]) and sorted(r.n_tokens for r in got) == want
        assert [r.start for r in got] == [sum(x.n_tokens for x in got[:k]) for k in range(60)]


def test_long_texts_go_in_parts(monkeypatch):
    from eventfacets.llm import tokenids

    rng = random.Random(4)
    texts = [" ".join(rng.choice(["the", "cat's", "x1", "\n\n", "  ", "é!", "日本"]) for _ in range(n)) for n in (5, 400, 900)] + ["a" * 300, " " * 300, None]
    monkeypatch.setattr(tokenids, "PART", 64)
    monkeypatch.setattr(tokenids, "MOST_PIECES", 16)  # the table is cut back again and again
    assert all("".join(tokenids.parts(t)) == t for t in texts if t)
    assert max(len(p) for p in tokenids.parts(texts[2])) < 200
    table = tokenids.PieceTable(tokenids.public_path())
    for _ in range(2):
        assert [x.tolist() for x in table.encode(texts)] == [[*x, 2] for x in library_ids(texts)]


def test_grammar_goes_on_until_no_pair_is_frequent(monkeypatch):
    import numpy as np

    from eventfacets.llm import tokenids

    rng = np.random.default_rng(3)
    ids = np.concatenate([rng.zipf(1.3, 30000) % 500, np.full(1001, 7), np.tile([1, 2, 2, 3], 500)]).astype(np.uint32)
    for most_sorted in (1 << 18, 64):  # exact counts, and counts by bucket
        monkeypatch.setattr(tokenids, "SORTED", most_sorted)
        seq, rules, base = tokenids.compress(ids)
        left = collections.Counter()
        k = 0
        while k + 1 < len(seq):  # occurrences that don't overlap
            pair = (int(seq[k]), int(seq[k + 1]))
            left[pair] += 1
            k += 2 if k + 2 < len(seq) and seq[k] == seq[k + 1] == seq[k + 2] else 1
        assert max(left.values()) < tokenids.LEAST and len(seq) < len(ids) - 2500


def test_grammar_round_trip():
    import numpy as np

    from eventfacets.llm.tokenids import Shard, compress, pack

    rng = np.random.default_rng(2)
    for docs in ([np.tile(np.arange(50, dtype=np.uint32), 300), rng.integers(0, 50257, 777).astype(np.uint32), np.array([2], np.uint32)], [np.full(5000, 7, np.uint32)], [rng.integers(0, 4, 20000).astype(np.uint32)], [np.array([2], np.uint32)]):
        s = Shard(pack(docs))
        assert [x.tolist() for x in s.all()] == [x.tolist() for x in docs]
        assert all(s.document(k).tolist() == d.tolist() for k, d in enumerate(docs))
    seq, rules, base = compress(np.tile(np.arange(50, dtype=np.uint32), 300))
    assert len(seq) < 15000 / 8 and len(rules) and rules.max() < base + len(rules)


def test_hash_table_grows():
    import numpy as np

    from eventfacets.llm.tokenids import HashTable

    rng, t, known = np.random.default_rng(1), HashTable(4), {}
    for _ in range(20):
        keys = np.setdiff1d(np.unique(rng.integers(1, 2**64, 40, dtype=np.uint64) >> np.uint64(int(rng.integers(0, 50)))), np.array([0, *known], np.uint64))
        t.add(keys, np.arange(len(known), len(known) + len(keys), dtype=np.int32))
        known.update(zip(keys.tolist(), range(len(known), len(known) + len(keys))))
        asked = np.array([*known, 12345678901234567], np.uint64)
        assert t.find(asked).tolist() == [*known.values(), known.get(12345678901234567, -1)]


def test_shard_starts(spark):
    from eventfacets.llm.tokenids import shard_starts

    n = [(p, s, (p * 7 + s * 3) % 5 + 1) for p in range(40) for s in range(p % 4)]
    got = {(r.part, r.shard): r.before for r in shard_starts(spark.createDataFrame(n, "part int, shard int, n_ids long"), block=8).collect()}
    at = 0
    for p, s, k in n:
        assert got[p, s] == at
        at += k


# -- 5 -----------------------------------------------------------------------------------------------------------------

PAGE = """<!DOCTYPE html><html><head><title>No</title><script>var t="</p>";</script><style>p{}</style></head><body>
<header><h2>Site</h2></header><nav><ul><li><a href=x>Menu one</a><li><a href=y>Menu two</a></ul></nav><div class="cookie-notice">We use cookies.</div><div class="ad">Buy, now.</div>
<article><header><h1>The  title &amp; more</h1></header><p>First paragraph, with a <a href=z>link</a>, <b>bold<br>and</b> more text. It goes on.
<p>Second one: caf&eacute; &#x41;&lt;b&gt;, and a longer sentence to read.</p><!-- gone --><aside>Side story.</aside><form><p>Mail? <input></p></form>
<section class="comments"><p>Nice article, I agree with all of it, really.</p></section></article>
<div id="sidebar"><p>Other stories, that are long enough, to be taken for text. Or not.</p></div><footer>&copy; nobody.</footer></body></html>"""


def test_html_main_text(spark):
    from eventfacets.llm.html_main import extract_pages, main_text

    assert main_text(PAGE) == "The title & more\nFirst paragraph, with a link, bold and more text. It goes on.\nSecond one: café A<b>, and a longer sentence to read."
    no_article = "<body><ul><li><a>Home</a></li><li><a>News</a></li></ul><div><p>A long text, which has commas, and stops. More of it.</p><p>And a second paragraph, of some length, too.</p></div><div><a>one</a> <a>two</a></div></body>"
    assert main_text(no_article) == "A long text, which has commas, and stops. More of it.\nAnd a second paragraph, of some length, too."
    listed = "<article><h1>T</h1><p>A long paragraph, with commas, and more than enough text to count.</p><ul><li>a</li><li>b c</li></ul><table><tr><td>1</td><td>2</td></tr></table><blockquote>So.</blockquote><ul class=x><li><a>only link</a></li></ul></article>"
    assert main_text(listed).split("\n") == ["T", "A long paragraph, with commas, and more than enough text to count.", "a", "b c", "1", "2", "So.", "only link"]
    for odd in (None, "", "<", "<p", "<!--", "<a href='", "<script>", "&", "</p></div>", "<article>"):
        assert isinstance(main_text(odd), str)
    assert main_text("<article><p>cut off he") == "cut off he"
    df = spark.createDataFrame([(1, "u", PAGE, "x"), (None, None, None, "y"), (1, "u", PAGE, "x")], "page_id long, url string, html string, text string")
    got = extract_pages(df).collect()
    assert len(got) == 3 and sum(r.text == "" for r in got) == 1
    assert extract_pages(df.limit(0)).count() == 0


def random_page(rng):
    """A tree of (tag, attributes, children) and strings, and its html."""
    words_ = ["word", "Ähre,", "is", "so.", "x", "really!", "long-winded", "&amp;", "日本"]

    def node(depth):
        if depth > 5 or rng.random() < 0.35:
            return " ".join(rng.choice(words_) for _ in range(rng.choice([1, 2, 8, 40])))
        tag = rng.choice(["div", "div", "section", "article", "blockquote", "table", "a", "b", "span", "nav", "footer"])
        attributes = rng.choice(["", "", "", ' class="menu"', ' id=searchBox', ' role="main"', " hidden", ' title="a > b"'])
        return (tag, attributes, apart(node(depth + 1) for _ in range(rng.randint(0, 4))))

    def apart(children):
        """Strings side by side would be one text of a page."""
        out = []
        for c in children:
            if not (isinstance(c, str) and out and isinstance(out[-1], str)):
                out.append(c)
        return out

    tree = ("body", "", apart(node(0) for _ in range(rng.randint(1, 5))))
    render = lambda n: n if isinstance(n, str) else f"<{n[0]}{n[1]}>{''.join(map(render, n[2]))}</{n[0]}>"
    return tree, render(tree)


def slow_main_text(tree):
    """Scores by path straight from a tree."""
    import html

    block_tags = {"body", "div", "section", "article", "blockquote", "table", "nav", "footer"}
    found, block = [], [0]

    def walk(n, path, link, skipped):
        if isinstance(n, str):
            if not skipped:
                found.append((html.unescape(n), path, block[0], link))
            return
        tag, attributes, inside = n
        weak = "menu" in attributes or "search" in attributes
        skipped = skipped or tag in ("nav", "footer") or "hidden" in attributes
        block[0] += tag in block_tags
        for x in inside:
            walk(x, path + ((tag, weak),) if tag in block_tags or weak else path, link or tag == "a", skipped)
        block[0] += tag in block_tags

    walk(tree, (), False, False)
    paths = list(dict.fromkeys(p for _, p, _, _ in found))
    of = {p: [(t, a) for t, q, _, a in found if q == p] for p in paths}
    mean = lambda p, f, most: min(most, sum(f(t) for t, _ in of[p]) / len(of[p]))
    long, marks = ([mean(p, f, most) for p in paths] for f, most in ((lambda t: len(t.strip()), 400), (lambda t: sum(c in ".,;:!?…。，、；：！？" for c in t), 10)))
    near = lambda x, i: 0.25 * x[max(i - 1, 0)] + 0.5 * x[i] + 0.25 * x[min(i + 1, len(x) - 1)]
    main, weak = ({p: any(pred(x) for x in p) for p in paths} for pred in (lambda x: x[0] == "article", lambda x: x[1]))
    has = any(main[p] and not weak[p] for p in paths)
    score = {}
    for i, p in enumerate(paths):
        free = 1 - sum(len(t.strip()) for t, a in of[p] if a) / max(1, sum(len(t.strip()) for t, _ in of[p]))
        score[p] = math.sqrt(near(long, i)) * math.log1p(1 + near(marks, i)) * free**2 * (0.002 if weak[p] else 1) * (0.002 if has and not main[p] else 1)
    top = max(score.values(), default=0)
    out = {}
    for t, p, b, _ in found:
        if score[p] > 0 and score[p] >= top * (0.01 if main[p] else 0.12):
            out[b] = out.get(b, "") + t
    return "\n".join(x for x in (" ".join(t.split()) for t in out.values()) if x)


def test_html_equals_plain_scores():
    from eventfacets.llm.html_main import main_text

    rng, differ = random.Random(11), 0
    for _ in range(400):
        tree, page = random_page(rng)
        assert main_text(page) == slow_main_text(tree), page
        differ += main_text(page) != "" and len(main_text(page)) < len(re.sub("<[^>]*>", "", page)) / 2
    assert differ > 20


def test_html_ratios_decide(monkeypatch):
    """With flat ratios, links and names alone decide, and other texts come out; names alone never empty a page."""
    from eventfacets.llm import html_main

    pages = ["<div><p>" + "A long text, with marks. " * 20 + "</p></div><section>home</section><blockquote>up</blockquote><center>top</center>", '<div class="search-results"><p>A long article text.</p></div>',
             '<article><p>One, two.</p><div class="share">Share</div></article>', "<article><h1><a href='/'>T</a></h1><p>x</p></article><div>away</div>"]
    assert [html_main.main_text(p) for p in pages[1:]] == ["A long article text.", "One, two.", "T\nx"]
    assert "top" not in html_main.main_text(pages[0]) and "marks." in html_main.main_text(pages[0])
    monkeypatch.setattr(html_main, "MOST_LENGTH", 1)
    monkeypatch.setattr(html_main, "MOST_MARKS", 0)
    assert "top" in html_main.main_text(pages[0])


def test_html_is_read_in_time(spark):
    import time

    from eventfacets.llm.html_main import extract_pages, main_text

    t = time.process_time()
    for page in ("<div>" * 60000, "<li><div>" * 40000, '<a href="x>bad</a> ' * 20000, "<" * 300000, "<p class=it's>" * 20000):
        main_text(page)
    assert time.process_time() - t < 20  # one pass each; a walk of the stack a tag would take many minutes
    assert main_text('<p>one, <a href="x>two</a> three.</p>') == "one, two three."
    df = spark.createDataFrame([(1, "u", "<p>long text, here.</p>" * 50000, "x"), (None, None, None, "y"), (1, "u", "", "z")], "page_id long, url string, html string, text string")
    assert sorted((r.page_id or 0, len(r.text)) for r in extract_pages(df).collect()) == [(0, 0), (1, 0), (1, 50000 * 17 - 1)]
    assert extract_pages(df.limit(0)).count() == 0


# -- 6 -----------------------------------------------------------------------------------------------------------------


def slow_fingerprint(t):
    import xxhash

    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    w = words(low)
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_components(fps):
    root = {f: f for f in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in root:
        for b in root:
            if (a ^ b).bit_count() <= 2:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {f: find(f) for f in root}


def test_simhash(docs, empty):
    from eventfacets.llm import simhash

    got = simhash.near_duplicates(docs).collect()
    fps = [(i, slow_fingerprint(t)) for i, t, _ in rows()]
    comp = slow_components({f for _, f in fps})
    least = {}
    for i, f in fps:
        if i is not None:
            least[comp[f]] = min(least.get(comp[f], i), i)
    same([(r.doc_id, r.fp % 2**64, r.component_id) for r in got], [(i, f, least.get(comp[f])) for i, f in fps])
    assert simhash.near_duplicates(empty).count() == 0
    kept = simhash.first_of_each_group(docs)
    assert kept.columns == docs.columns and kept.count() == len(set(comp.values()))


def test_covering_masks_and_chains(spark):
    """Any two bits are missing from some mask, and chains of links of two bits become one component."""
    from eventfacets.llm import simhash
    from eventfacets.llm.graph import components

    assert all(any(not m & (1 << a | 1 << b) for m in simhash.MASKS) for a in range(64) for b in range(64))
    rng = random.Random(4)
    fps = set()
    for _ in range(25):
        x = rng.getrandbits(64)
        for _ in range(rng.randint(1, 12)):
            fps.add(x)
            for _ in range(rng.choice([1, 2, 2, 3])):
                x ^= 1 << rng.randrange(64)
    signed = {simhash._signed(f): f for f in fps}
    edges = components(simhash.links(spark.createDataFrame([(f,) for f in signed], "fp long")))
    got = {f: f for f in signed} | {r.u: r.v for r in edges.collect()}
    want = slow_components(fps)
    groups = collections.defaultdict(set), collections.defaultdict(set)
    for f in signed:
        groups[0][got[f]].add(f)
        groups[1][want[signed[f]]].add(f)
    same(map(sorted, groups[0].values()), map(sorted, groups[1].values()))


# -- 7 -----------------------------------------------------------------------------------------------------------------


def test_decontamination(spark, docs, empty):
    from eventfacets.llm import decontam

    rng = random.Random(8)
    vocabulary = [f"v{i}" for i in range(400)]
    text = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    items = [(i, text(rng.randint(12, 30)).capitalize() + ". " + text(rng.randint(3, 9)).capitalize() + ".") for i in range(40)] + [(40, None), (41, ""), (42, "too short"), (3, text(20))]
    rows_ = [(i, text(200) if i % 4 else f"{text(rng.randint(0, 150))} {items[i % 40][1].upper()} {text(rng.randint(0, 90))}") for i in range(80)]
    near = items[5][1].split()
    near[0] = "changed"
    rows_ += [(100, text(30) + " " + " ".join(near)), (101, " ".join(items[6][1].split()[:8])), (102, None), (103, ""), (None, items[7][1])]
    df, bench = spark.createDataFrame(rows_, "doc_id long, text string").repartition(3), spark.createDataFrame(items, "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontam.find_leaks(df, bench).collect()}
    want = {(i, i % 40) for i in range(0, 80, 4)} | {(100, 5), (None, 7)}
    assert got == want
    kept = {r.doc_id for r in decontam.clean_documents(df, bench).collect()}
    assert kept == {i for i, _ in rows_} - {i for i, _ in want}
    assert decontam.find_leaks(df, bench.limit(0)).count() == 0 and decontam.clean_documents(df, bench.limit(0)).count() == len(rows_)
    assert decontam.find_leaks(empty, bench).count() == 0


def test_items_in_all_scripts_and_short_ones_are_searched(spark):
    from eventfacets.llm import decontam

    cyrillic = "Сколько будет семь раз по восемь яблок. Ответ пятьдесят шесть."
    items = [(0, cyrillic), (1, "水的沸点是多少度？一百度。"), (2, "Name the capital"), (3, "ποια είναι"), (4, "?!"), (5, "今日は。晴れ。です。ね。はい。そう。"), (6, " ".join(f"w{i}" for i in range(9)))]
    rows_ = [(0, f"до этого {cyrillic} и после"), (1, "他问水的沸点是多少度，一百度吧"), (2, "please name the capital, now"), (3, "name a capital; the capital name"), (4, "Και ΠΟΙΑ ΕΊΝΑΙ αυτή"), (5, "?! nothing"), (6, "また今日は晴れですねはいそうか"), (7, "水的沸点"), (8, None)]
    df, bench = spark.createDataFrame(rows_, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    want = {(0, 0), (1, 1), (2, 2), (4, 3), (6, 5)}
    assert {(r.doc_id, r.item_id) for r in decontam.find_leaks(df, bench).collect()} == want
    assert {r.doc_id for r in decontam.clean_documents(df, bench).collect()} == {3, 5, 7, 8}
    short = bench.where("item_id = 2")  # no longer item beside it
    assert [r.doc_id for r in decontam.find_leaks(df, short).collect()] == [2]


def test_block_max_search_equals_full_scan():
    """The pruned search returns all items at or above the threshold, with BM25's scores."""
    from eventfacets.llm import decontam

    rng = random.Random(2)
    vocabulary = [f"t{int(rng.paretovariate(0.7))}" for _ in range(300)]
    items = [(i, " ".join(rng.choice(vocabulary) for _ in range(rng.randint(8, 30)))) for i in range(60)]
    counts = [collections.Counter(decontam.words_of(t)) for _, t in items]
    df = collections.Counter(w for c in counts for w in c)
    mean = sum(sum(c.values()) for c in counts) / len(items)
    index = decontam.Index(items)
    for _ in range(20):
        passage = [rng.choice(vocabulary) for _ in range(60)]
        got = {index.ids[k]: s for _, k, s, _ in index.search([passage], 0.35)}
        want = {}
        for (i, _), c in zip(items, counts):
            size = sum(c.values())
            gain = {w: math.log(1 + (60 - df[w] + 0.5) / (df[w] + 0.5)) * f * 2.2 / (f + 1.2 * (0.25 + 0.75 * size / mean)) for w, f in c.items()}
            s = sum(g for w, g in gain.items() if w in set(passage)) / sum(gain.values())
            if s >= 0.35:
                want[i] = s
        assert got == pytest.approx(want)


def test_items_in_groups_and_texts_in_batches(spark, monkeypatch):
    """Groups of items, turns of passages and batches of texts find the same leaks as one text at a time."""
    from eventfacets.llm import decontam

    rng = random.Random(6)
    vocabulary = [f"t{int(rng.paretovariate(0.8))}" for _ in range(900)]
    items = [(i, " ".join(rng.choice(vocabulary) for _ in range(rng.randint(1, 40))) + ".") for i in range(300)]
    texts = [" ".join(rng.choice(vocabulary) for _ in range(rng.randint(0, 700))) + (" " + items[i * 7 % 300][1] if i % 3 else "") for i in range(120)] + [None, ""]
    index = decontam.Index(items)
    one = [index.leaks([t])[0] for t in texts]
    assert sum(map(len, one)) >= 80
    monkeypatch.setattr(decontam, "TURN", 3)
    assert index.leaks(texts) == one
    df, bench = (spark.createDataFrame(list(rows_), kinds) for rows_, kinds in ((enumerate(texts), "doc_id long, text string"), (items, "item_id long, text string")))
    whole = {(r.doc_id, r.item_id) for r in decontam.find_leaks(df, bench).collect()}
    assert whole == {(i, x[0]) for i, found in enumerate(one) for x in found}
    monkeypatch.setattr(decontam, "GROUP", 60)
    want = {(i, i * 7 % 300) for i in range(120) if i % 3}
    assert want <= {(r.doc_id, r.item_id) for r in decontam.find_leaks(df, bench).collect()}
    assert want <= whole


# -- 8 and 9 -----------------------------------------------------------------------------------------------------------


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, last = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(row[-1] + 1, last[j] + 1, last[j - 1] + (x != y)))
    return row[-1]


def test_levenshtein_lexicon():
    from eventfacets.llm.toxicity import Lexicon

    rng = random.Random(6)
    terms = {"idiot": 3.0, "scum": 2.0, "worthless": 4.0, "stupid": 1.0}
    lexicon = Lexicon(terms, {"achl": 0.5})
    tried = ["idiot", "idot", "ideeot", "scvm", "w0rthles", "worthlesss", "stupidd", "tupid", "achlich", "ac", "", "x"]
    for t in terms:
        for _ in range(60):
            w = list(t)
            for _ in range(rng.randint(0, 3)):
                k = rng.randrange(len(w) + 1)
                w[k : k + rng.randint(0, 1)] = rng.choice(["", "a", "z"])
            tried.append("".join(w))
    for w in tried:
        allowed = lambda t: 0 if len(t) < 5 else 1 if len(t) < 8 else 2
        want = [(s, "fuzzy" if edits(t, w) else "word") for t, s in terms.items() if edits(t, w) <= allowed(t)] + ([(0.5, "stem")] if w.startswith("achl") else [])
        assert lexicon.find(w) == (max(want)[::-1] if want else None), w


def test_context_lowers_quotations():
    from eventfacets.llm.toxicity import Lexicon, features

    lexicon = Lexicon({"idiot": 3.0}, {})
    plain, quoted, reported = (features(t, lexicon) for t in ("the man is an idiot today", 'the man is an "idiot" today', "they said idiot to him today"))
    assert plain[2] > quoted[2] and plain[2] > reported[2] and quoted[6] == 1.0


@pytest.mark.parametrize("name, folds, out, column, threshold, least", [("op8_toxicity", 5, 0, "toxic", 0.5, 0.93), ("op9_quality_knn", 4, 2, "quality", 0.7, 0.97)])
def test_classifiers_on_held_out_rows(spark, name, folds, out, column, threshold, least):
    from eventfacets.llm.queries import QUERIES

    sf = "/root/testdata/sf0.01"
    got = QUERIES[name](spark, sf).collect()
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    assert len(got) == docs.count()
    truth = {r.doc_id: r[column] for r in labels.collect()}
    for r in got:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % folds == out) and 0 <= r.score <= 1 and r.predicted == int(r.score >= threshold)
    held = [r.predicted == truth[r.doc_id] for r in got if r.held_out and r.doc_id in truth]
    assert sum(held) / len(held) >= least


def test_quality_equals_plain_neighbours():
    """Scores are the votes of the nearest sample vectors, found one by one."""
    from eventfacets.llm import knn_quality as knn

    rng = random.Random(3)
    make = lambda good: " ".join(rng.choice(["the", "house", "stands", "near", "a", "river."] if good else ["$$$", "BUY!!", "now", "|", "x9"]) for _ in range(rng.randint(1, 60)))
    sample = [(make(i % 2), i % 2) for i in range(60)] * 2  # ties
    model = knn.fit(sample, {0: 300, 1: 900})
    texts = [make(i % 3) for i in range(40)] + [None, "", "x"]
    vector = lambda t: [float(x) for x in model.latent([t])[0]]
    known = [vector(t) for t, _ in sample]
    for t, got in zip(texts, model.scores(texts)):
        v = vector(t)
        cosines = [sum(a * b for a, b in zip(v, w)) for w in known]
        least = sorted(cosines, reverse=True)[knn.NEIGHBOURS - 1]
        near = [i for i, c in enumerate(cosines) if c >= least - 1e-6]
        votes = [max(cosines[i], 0) ** knn.SHARPNESS * (300 if sample[i][1] == 0 else 900) + 1e-12 for i in near]
        assert got == pytest.approx(sum(n * sample[i][1] for n, i in zip(votes, near)) / sum(votes), abs=2e-3)


def slow_toxic_features(text, words_, stems, plain):
    """Every word against every term by edit distance, then the context of each hit."""
    text = (text or "").lower()
    found = [(m[0], m.start(), m.end()) for m in re.finditer(r"\w+", text)]

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a):
            out = [i + 1]
            for j, y in enumerate(b):
                out.append(min(row[j + 1] + 1, out[j] + 1, row[j] + (x != y)))
            row = out
        return row[-1]

    def hit(w):
        best = []
        for term, weight in words_.items():
            allowed = 0 if len(term) < 5 or term not in plain else 1 if len(term) < 8 else 2
            if (d := distance(w, term)) <= allowed:
                best.append((weight, "fuzzy" if d else "word"))
        best += [(weight, "stem") for s, weight in stems.items() if w.startswith(s)]
        return max(best) if best else None

    said, you, marks = {"said", "quote"}, {"you", "your"}, '"“”„«»‹›'
    weights, kinds, quoted = [], collections.Counter(), 0
    for i, (w, a, b) in enumerate(found):
        if not (m := hit(w)):
            continue
        weight, kind = m
        left, right = found[max(0, i - 6)][1], found[min(len(found) - 1, i + 6)][2]
        near = {x for x, _, _ in found[max(0, i - 6) : i + 7]}
        if sum(c in marks for c in text[left:a]) % 2 == 1 and any(c in marks for c in text[b : right + 1]) or near & said:
            weight, quoted = 0.3 * weight, quoted + 1
        elif near & you:
            weight *= 1.25
        kinds[kind] += 1
        weights.append((i, weight))
    n, clear = len(found), kinds["word"] + kinds["fuzzy"]
    if not weights:
        return [0.0] * 7 + [math.log1p(n)]
    total = sum(w for _, w in weights)
    densest = max(sum(w for j, w in weights if i - 25 < j <= i) for i, _ in weights)
    return [math.log1p(clear), math.log1p(kinds["stem"]), math.log1p(total), min(5, 100 * total / (n + 20)), min(5, 100 * clear / (n + 20)), math.log1p(densest), quoted / len(weights), math.log1p(n)]


def test_toxic_scores_equal_plain_ones(monkeypatch):
    """Scores are the logistic of features that every word's edit distance to every term gives, also if the automaton forgets its states."""
    import numpy as np

    from eventfacets.llm import toxicity

    words_, stems, plain = {"idiot": 3.0, "worthless": 2.5, "scum": 2.0, "vermin": 1.5}, {"trash": 1.2}, {"idiot", "worthless", "scum"}
    rng = random.Random(5)
    pool = ["idiot", "idiots", "idoit", "idyot", "worthles", "wrothless", "scum", "scam", "vermin", "vermim", "trashy", "trash", "you", "said", "a", "house", "river", "“", "”", '"', "and", "the"]
    texts = [" ".join(rng.choice(pool[10:] if rng.random() < 0.6 else pool) for _ in range(rng.randint(0, 60))) for _ in range(80)] + [None, "", "idiot"]
    model = toxicity.Model((words_, stems, plain), np.arange(8) / 10, np.ones(8) + np.arange(8), np.array([0.5, 0.3, 1.0, 0.2, 0.1, 0.4, -1.0, -0.2, -0.5]))
    want = []
    for t in texts:
        x = (np.array(slow_toxic_features(t, words_, stems, plain)) - model.centre) / model.scale
        want.append(1 / (1 + math.exp(-(float(x @ model.b[:-1]) + model.b[-1]))))
    assert model.scores(texts) == pytest.approx(want)
    monkeypatch.setattr(toxicity, "MOST_STATES", 3)
    monkeypatch.setattr(toxicity, "MOST_WORDS", 2)
    assert model.scores(texts) == pytest.approx(want) and len(model.lexicon.states) < 60


def test_classifiers_take_odd_rows(docs, empty):
    from eventfacets.llm import knn_quality, toxicity

    for module, score in ((toxicity, toxicity.score_toxicity), (knn_quality, knn_quality.score_quality)):
        for sample, counts in (([], {}), ([("only one", 1)], {1: 4}), ([("you idiot", 1), ("fine words here", 0)] * 3, {0: 9, 1: 3})):
            model = module.fit(sample, counts)
            got = score(docs, model).collect()
            assert len(got) == len(rows()) and all(0 <= r.score <= 1 for r in got)
            assert score(empty, model).count() == 0


def test_quality_scores_stay_at_most_one():
    """Neighbours of one label only: the two sums of their votes may round apart."""
    import numpy as np

    from eventfacets.llm.knn_quality import TERMS, Model

    rng = np.random.default_rng(3)
    vectors = np.abs(rng.standard_normal((8, 40)))
    model = Model(np.ones(TERMS, np.float32), np.abs(rng.standard_normal((TERMS, 8))).astype(np.float32), (vectors / np.linalg.norm(vectors, axis=0)).astype(np.float32), np.ones(40), rng.random(40) + 0.5)
    scores = model.scores([f"word{i} another word {i * i} here" for i in range(300)])
    assert scores.max() == 1 and scores.min() > 0.999999
