"""Small cases, edges and brute-force twins of the pipeline operators."""

import random
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from meshlake.llm import html_blocks, html_scan, line_frequency, mixing, packing, paragraphs, quality, queries, text, tokens, topk, training_order, warc

from .brute import ASCII_LOWER, WORD

SF = "/root/testdata/sf0.001"
EDGE = "doc_id long, text string, source string, extra int, length long, n_words int"
ROWS = [(1, "a b c d e f g h i j k l", "x", 1, 2, 3), (1, "a b c d e f g h i j k l", "x", 1, 2, 3), (2, None, None, 1, 2, 3), (3, "", "x", None, None, None), (None, "q " * 3000, "y", 1, 2, 3), (5, " \n\t ", None, 1, 2, 3), (6, "É ê ü x", "é", 1, 2, 3)]


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(ROWS, EDGE)


def test_word_spans_and_hashes():
    rng = random.Random(2)
    texts = ["".join(rng.choice("aB é\n\t x ") for _ in range(rng.randrange(60))) for _ in range(200)] + ["", None, "x" * 3_000_000]
    batch = pa.RecordBatch.from_pydict({"t": pa.array(texts, pa.string())})
    got, at = {}, 0
    for rows, data, offsets in text.slices(batch, "t"):
        w = text.Words(data, offsets, lower=True)
        for g in range(rows.num_rows):
            want = WORD.findall((texts[at] or "").translate(ASCII_LOWER))
            a, b = w.first[g], w.first[g + 1]
            assert [w.data[s:e].tobytes().decode() for s, e in zip(w.starts[a:b], w.ends[a:b], strict=True)] == want
            for word, h in zip(want, w.hashes[a:b].tolist(), strict=True):
                assert got.setdefault(word, h) == h
            at += 1
    assert len(set(got.values())) == len(got)


def test_packing_plan_is_whole_and_tight():
    rng = np.random.default_rng(4)
    for case in range(60):
        cap = int(rng.integers(1, 60))
        counts = np.zeros(cap + 1, np.int64)
        counts[1:] = rng.integers(0, 9, cap) * (rng.random(cap) < 0.6)
        bins, ranks = {}, Counter()
        for length, first, n, bin_, each, offset in packing.plan_bins(counts, cap).tolist():
            assert ranks[length] == first
            ranks[length] += n
            for r in range(n):
                bins.setdefault(bin_ + r // each, []).append((offset + r % each * length, length))
        assert all(ranks[x] == counts[x] for x in range(1, cap + 1)), case
        for items in bins.values():
            at = 0
            for offset, length in sorted(items):
                assert offset == at
                at += length
            assert at <= cap
            assert sum(3 * x > cap for _, x in items) <= 2
        # First-fit decreasing, one by one, as the yardstick.
        gaps = []
        for x in sorted((x for x in range(1, cap + 1) for _ in range(counts[x])), reverse=True):
            i = next((i for i, g in enumerate(gaps) if g >= x), None)
            if i is None:
                gaps.append(cap - x)
            else:
                gaps[i] -= x
        assert len(bins) <= max(len(gaps), 1)


def test_packing_of_edges(edge):
    got = packing.best_fit_pack(tokens.token_pieces(edge, queries.byte_bpe(), 64), 64).collect()
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for items in by.values():
        at = 0
        for o, n in sorted(items):
            assert o == at
            at += n
        assert at <= 64
    assert sorted(r.length for r in got if r.doc_id in (2, 3)) == [1, 1]
    assert len([r for r in got if r.doc_id == 1]) == 2
    assert packing.best_fit_pack(tokens.token_pieces(edge.limit(0), queries.byte_bpe(), 64), 64).count() == 0


def test_packing_of_the_table_by_plain_rules(spark):
    """Every piece by the tokenizer itself, sequences gapless and within 2048, and no more of them than first-fit decreasing takes."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(queries.byte_bpe())
    want, lengths = {}, []
    for r in spark.read.parquet(f"{SF}/documents.parquet").collect():
        ids = [*t.encode(r.text or "", add_special_tokens=False).ids, 0]
        head = (len(ids) - 1) % 2048 + 1
        for k, (a, b) in enumerate(zip([0, *range(head, len(ids), 2048)], [*range(head, len(ids) + 1, 2048)], strict=True)):
            want[r.doc_id, k] = a, b - a, zlib.crc32(np.array(ids[a:b], "<u4").tobytes())
            lengths.append(b - a)
    got = queries.op2_best_fit_packing(spark, SF).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got} == want and len(got) == len(want)
    bins = {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for items in bins.values():
        items.sort()
        assert items[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(items, items[1:], strict=False)) and sum(n for _, n in items) <= 2048
    gaps = []
    for n in sorted(lengths, reverse=True):
        i = next((i for i, g in enumerate(gaps) if g >= n), None)
        if i is None:
            gaps.append(2048 - n)
        else:
            gaps[i] -= n
    assert -(-sum(lengths) // 2048) <= len(bins) <= len(gaps)


def test_derivatives_of_the_pages_by_plain_rules(spark):
    from html import unescape
    from urllib.parse import urljoin

    pages = {r.page_id: r for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    rows = queries.op1_warc_derivatives(spark, SF).collect()
    assert len(rows) == 2 * len(pages)
    for r in rows:
        page = pages[r.page_id]
        assert r.target_uri == page.url and r.payload_digest == warc.digest(page.html.encode()) and r.block_digest == warc.digest(r.block.encode()) and r.content_length == len(r.block.encode())
        if r.record_type == "conversion":
            body = re.sub(r"(?s)<!--.*?-->|<(script|style|title)\b.*?</\1>", "", page.html)
            lines = (" ".join(unescape(re.sub(r"<[^>]*>", "", x.replace("<br>", " "))).split()) for x in re.split(r"</?(?!/?(?:b|br|a|i|em|strong|span)\b)[a-zA-Z!][^>]*>", body))
            assert r.block == "\n".join(x for x in lines if x)
        else:
            links = [line.partition(": ")[2] for line in r.block.split("\r\n") if line.startswith("outlink: ")]
            assert links == [urljoin(page.url, unescape(x)) for x in re.findall(r'<a href="([^"]*)"', page.html)]


def test_tokens_equal_the_tokenizer():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(queries.byte_bpe())
    t.encode_special_tokens = True
    rng = random.Random(9)
    texts = ["".join(rng.choice(["a", "B", " ", "  ", "\n", "'s", "é", " ", "　", "12", "!", "ü ", " x", "日本", "<|endoftext|>", "́", "\x85"]) for _ in range(rng.randrange(80))) for _ in range(400)] + [""]
    data, offsets = text.buffers(pa.array(texts))
    ids, to = tokens.tokenizer(queries.byte_bpe()).encode(data, offsets)
    for i, x in enumerate(texts):
        assert ids[to[i] : to[i + 1]].tolist() == t.encode(x, add_special_tokens=False).ids, x


def test_added_tokens_are_those_of_the_tokenizer_as_loaded(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(queries.byte_bpe())
    rng = random.Random(10)
    texts = ["".join(rng.choice(["a", " ", "  ", "\n", "'s", "é", "\u3000", "<|", "<|endoftext|>", " <|endoftext|>", "|>", "12", " x", "\x85"]) for _ in range(rng.randrange(60))) for _ in range(600)] + ["", "<|endoftext|>", "a  <|endoftext|>  b"]
    want = {i: t.encode(x, add_special_tokens=False).ids for i, x in enumerate(texts)}
    assert want[601] == [50256]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: np.frombuffer(r.ids, "<u4").tolist() for r in tokens.token_pieces(rows, queries.byte_bpe(), 1 << 20, end_id=7, with_ids=True).collect()}
    assert got == {i: [*x, 7] for i, x in want.items()}
    flat = Counter(x for r in training_order.token_stream(training_order.in_id_order(rows), queries.byte_bpe(), 64).collect() for x in np.frombuffer(r.ids, "<u2").tolist())
    assert flat[50256] == sum(x.count(50256) for x in want.values())


def test_pieces(edge):
    for r in tokens.token_pieces(edge, queries.byte_bpe(), 50, with_ids=True).collect():
        assert len(r.ids) == 4 * r.length and zlib.crc32(r.ids) == r.ids_crc32
    long = [r for r in tokens.token_pieces(edge, queries.byte_bpe(), 50).collect() if r.doc_id is None]
    assert [r.length for r in sorted(long, key=lambda r: r.piece)][1:] == [50] * (len(long) - 1) and sum(r.length for r in long) == max(r.start + r.length for r in long)


def test_mixing(spark, edge):
    for df in (edge, spark.read.parquet(f"{SF}/documents.parquet")):
        rows = mixing.mix_sources(df).collect()
        assert len(rows) == df.count() and all(r.taken in (0, r.size, 2 * r.size) for r in rows)
        assert sum({r.source: r.target for r in rows}.values()) == pytest.approx(1.5 * sum(r.size for r in rows))
        assert rows and sorted(map(str, rows)) == sorted(map(str, mixing.mix_sources(df.repartition(7)).collect()))
    for source, target in {r.source: r.target for r in rows}.items():
        own = [r for r in rows if r.source == source]
        assert target <= 2 * own[0].source_size and abs(sum(r.taken for r in own) - target) <= max(r.size for r in own) / 2
    assert mixing.mix_sources(edge.limit(0)).count() == 0
    for levels in (lambda n: F.lit(1), lambda n: n % 7 + 1):
        weighted = mixing.mix_sources(spark.read.parquet(f"{SF}/documents.parquet"), priority=levels).collect()
        assert len(weighted) == 200 and all(r.copies <= 2 for r in weighted)
        for source in {r.source for r in weighted}:
            own = [r for r in weighted if r.source == source]
            assert abs(sum(r.taken for r in own) - own[0].target) <= max(r.size for r in own) / 2


def test_mixing_prefers_what_has_priority(spark):
    """Sizes of equal counts and priorities 1, 2 and 3, and a target under the sources' own sizes: inclusion goes with priority."""
    rows = [(i, " ".join(["w"] * (50, 500, 2000)[i % 3]), "abc"[i // 3 % 3]) for i in range(5400)]
    got = mixing.mix_sources(spark.createDataFrame(rows, "doc_id long, text string, source string"), share=(1, 2)).collect()
    for source in "abc":
        own = [r for r in got if r.source == source]
        assert abs(sum(r.taken for r in own) - own[0].target) <= 1000  # half of the largest
        mean = [np.mean([r.copies for r in own if r.size == n]) for n in (50, 500, 2000)]
        level = next(x for x in (k / 1000 for k in range(3000)) if sum(600 * n * min(2, x * v) for n, v in ((50, 1), (500, 2), (2000, 3))) >= own[0].target)
        assert all(abs(m - min(2, level * v)) < 0.08 for m, v in zip(mean, (1, 2, 3), strict=True)), (mean, level)


def test_mixing_many_rows_without_ids(spark):
    """100,000 rows without an id, a third of them equal, and repeats of one id: no bucket holds them all, and the copies are those of the plain rule."""
    rows = spark.range(100_000).select(F.when(F.col("id") % 3 == 0, 7).alias("doc_id"), F.when(F.col("id") % 3 == 1, "one and the same").otherwise(F.concat_ws(" ", F.lit("words of"), F.col("id"))).alias("text"), F.element_at(F.array(F.lit("a"), F.lit("b"), F.lit(None)), (F.col("id") % 9 / 3).cast("int") + 1).alias("source"))
    got = mixing.mix_sources(rows).groupBy("source", "target").agg(F.count("*").alias("n"), F.sum("taken").alias("taken"), F.max("copies").alias("most"), F.max("size").alias("size")).collect()
    assert sum(r.n for r in got) == 100_000 and all(abs(r.taken - r.target) <= r["size"] and r.most <= 2 for r in got)


def test_quality(spark, edge):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality.learn(docs, labels)
    got = quality.scored(docs.join(labels, "doc_id"), model).where("crc32(cast(doc_id as string)) % 5 = 0").select("quality", "score").collect()
    assert sum((r.score >= 0.3) == (r.quality == 1) for r in got) >= 0.95 * len(got)
    out = quality.scored(edge, model).collect()
    assert len(out) == len(ROWS) and all(0 <= r.score <= 1 for r in out)
    assert quality.scored(edge.limit(0), model).count() == 0
    none = quality.learn(docs, labels.limit(0))
    assert quality.keep_good(edge, none).count() == len(ROWS) and quality.keep_good(edge, none).columns == edge.columns


def repeated(t):
    w = WORD.findall(t or "")
    n = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    return len({i + j for i in range(len(w) - 4) if n[tuple(w[i : i + 5])] > 1 for j in range(5)})


def test_line_frequency(spark, edge):
    rng = random.Random(6)
    rows = [(i, " ".join(rng.choice("abcdef") for _ in range(rng.randrange(40))), "h") for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r.doc_id: r for r in line_frequency.line_frequency(df, F.col("source")).collect()}
    assert all(got[i].n_repeat_words == repeated(t) for i, t, _ in rows)
    boiler = "Home About 7 Contact Shop Press Jobs\nTerms of use apply to visitors here\nFollow this page on every social network"
    own = lambda i, n: " ".join(f"{chr(97 + i % 26)}{chr(97 + i // 26)}{chr(97 + k)}" for k in range(n))
    rows = [(i, f"{boiler}\n{own(i, 12 if i % 2 else 4)}", "s") for i in range(60)] + [(100, f"{boiler}\n{own(100, 4)}", "other")]
    got = {r.doc_id: r for r in line_frequency.line_frequency(spark.createDataFrame(rows, "doc_id long, text string, source string"), F.col("source")).collect()}
    assert all(got[i].removed_words == 21 and got[i].kept == bool(i % 2) for i in range(60)) and got[100].kept and got[100].removed_words == 0
    copies = spark.createDataFrame([(i, f"{boiler} and more words than ten in all", "s") for i in range(60)], "doc_id long, text string, source string")
    assert copies.count() == line_frequency.line_frequency(copies, F.col("source")).where("kept and removed_words = 0").count()
    assert line_frequency.line_frequency(edge, F.col("source")).count() == len(ROWS)
    assert line_frequency.line_frequency(edge.limit(0), F.col("source")).count() == 0
    marked = line_frequency.frequent_lines(spark.createDataFrame(rows[:60], "doc_id long, text string, source string"), F.col("source"))
    assert {r.text.count("\n") for r in line_frequency.without_frequent_lines(spark.createDataFrame(rows[:60], "doc_id long, text string, source string"), marked, F.col("source")).collect()} == {0}


PAGE = """<!DOCTYPE html><html><head><title>T &amp; t</title><style>p{}</style><script>var a="</p><p>x</p>";</script></head><body class="has-sidebar">
<header><a href="/">Home</a><p>Site name</p></header><nav><ul><li><a href="/a">A</a></li><li><a href=/b>B</a></ul></nav>
<div class="cookie-notice">We use cookies on this site, and this notice tells you all about it in many words indeed.</div>
<main><article><header><h1>Big &eacute; title</h1></header><p>First   para with <a href="#">one link</a> and<br>more words &#8212; here.<p>Second<!-- c --> one.
<div class="ad">Buy now, buy more, buy everything that there is to buy today.</div><form><label>Name</label><input></form>
<section class="comments"><p>I liked this article so very much that I wrote a long comment on it.</p></section></article></main>
<aside><p>Other things that you may want to read about on this site, at length.</p></aside><footer>&copy; 2024</footer></body></html>"""


def test_main_text(spark):
    assert html_blocks.main_text(PAGE) == "Big é title\n\nFirst para with one link and more words — here.\n\nSecond one."
    assert html_blocks.main_text(None) == html_blocks.main_text("") == html_blocks.main_text("<p") == ""
    div = "<div id=menu><a href=x>a</a> <a href=y>b</a></div>" + "".join(f"<div><p>{'word ' * 40}{i}</p></div>" for i in range(3)) + "<div><a href=z>c</a> | <a href=q>d</a></div>"
    assert html_blocks.main_text(div).count("word") == 120 and "a b" not in html_blocks.main_text(div) and "c |" not in html_blocks.main_text(div)
    x, y = html_blocks.table()
    assert np.mean([html_blocks.is_main(html_blocks.tree(), tuple(r)) == v for r, v in zip(x, y, strict=True)]) > 0.95
    df = spark.createDataFrame([(1, "u", PAGE, 1), (1, "u", PAGE, 1), (None, None, None, 2)], "page_id long, url string, html string, text int")
    got = html_blocks.extract(df).collect()
    assert len(got) == 3 and sorted(r.n_chars for r in got) == [0, len(html_blocks.main_text(PAGE)), len(html_blocks.main_text(PAGE))]
    assert html_blocks.extract(df.limit(0)).count() == 0


def test_pages_with_open_tags_keep_their_text(spark):
    body = f"<main><article><h1>Title here</h1><p>{'word ' * 40}end.</p></article></main>"
    want = html_blocks.main_text(f"<html><head><title>t</title></head><body>{body}</body></html>")
    assert want.count("word") == 40
    closed = "<button>b</button><svg><title>no</title><path d='M0'/></svg><select><option>no</select><object><object>no</object>no</object><noscript>no<p>no</noscript><template><div>no</template>"
    starts = ("<html><head><title>t</title><meta charset=utf-8><body>", "<html><head><title>t</title>", "<head><style>x</style><body>", f"<head></head><body>{closed}", "<body><svg/>", "<body><svg viewBox='0 > 1' />", "<body><math/>")
    starts += ("<body><div><button>Menu</div>", "<body><div><select><option>A<option>B</div>", "<body><object data=x>", "<body><head-bar></head-bar>", "<body><title-x></title-x><svg-icon></svg-icon>", "<body><div><button>Menu</div><button>no</button>")
    for start in starts:
        assert html_blocks.main_text(start + body) == want, start
        plain = html_blocks.plain_text(start + body)
        assert want.split("\n")[-1] in plain and not re.search(r"\bno\b", plain), start
    rows = spark.createDataFrame([(1, "http://h/", starts[0] + body)], "page_id long, url string, html string")
    assert html_blocks.extract(rows).first().text == want
    assert bytes(warc.derivatives(warc.responses(rows)).where("record_type = 'conversion'").first().block).decode().count("word") == 40
    assert html_blocks.blocks("<div>" * 20000 + "</p></svg>" * 20000) == []


def test_main_text_of_the_pages_is_the_article(spark):
    from html import unescape

    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        inside = re.search(r"<article>(.*?)(</article>|$)", r.html, re.S)[1]
        want = (" ".join(unescape(re.sub("<[^>]*>", "", b)).split()) for b in re.split(r"</?(?:p|h1)>", inside))
        assert html_blocks.main_text(r.html) == "\n\n".join(x for x in want if x)


def test_scanner_is_linear_and_keeps_text():
    from time import perf_counter

    for unit in ('<a "', "<p class='x", "<!--", "<!", "<title>", "<", "<script>", '<a ">', "<a \"'>", "<div>", "</p></svg>", "<a b='\"><c d=\"'>", "<p x=\"a'b>c", "<a href=x ", "<meta charset"):
        page = "<p>kept text</p>" + unit * (1_000_000 // len(unit))
        began = perf_counter()
        assert html_blocks.blocks(page)[0].text == "kept text"
        assert len([*warc.derived("r", "http://h/", "d", "", page.encode())]) == 2
        assert perf_counter() - began < 15, unit
    assert [b.text for b in html_blocks.blocks('<p class="x>one</p><p>two</p>')] == ["one", "two"]
    assert [b.text for b in html_blocks.blocks("<p title='a > b'>one</p><p title=a'b>two</p>")] == ["one", "two"]
    assert [t.name for t in html_scan.tags("a<b>c</b ><br/><!-- <i> --><?x?><script>if (a<b) '</s'</script>d")] == ["b", "b", "br", "", "", "script"]
    assert html_scan.attribute(' HREF="x" b=c d', "href") == "x" and html_scan.attribute(" b=c d", "d") == "" and html_scan.attribute(" b=c", "href") is None
    assert html_scan.closes_itself(" a='/'/") and html_scan.closes_itself("/") and not html_scan.closes_itself(" href=/x/")


def test_word_counts_and_link_densities_tell_main_text(spark):
    """The tree grown without the two flags still gives the article of every page; without link shares, or without word counts and flags, of next to none."""
    from html import unescape

    x, y = html_blocks.table()
    pages = [r.html for r in spark.read.parquet(f"{SF}/pages.parquet").collect()]

    def article(page):
        inside = re.search(r"<article>(.*?)(</article>|$)", page, re.S)[1]
        return "\n\n".join(t for t in (" ".join(unescape(re.sub("<[^>]*>", "", b)).split()) for b in re.split(r"</?(?:p|h1)>", inside)) if t)

    def right(*blank):
        node = html_blocks.grow(np.where(np.isin(html_blocks.FEATURES, blank), 0, x), y)
        out = 0
        for page in pages:
            found = html_blocks.blocks(page)
            rows = [[0.0 if n in blank else v for n, v in zip(html_blocks.FEATURES, r, strict=True)] for r in html_blocks.features(found)]
            out += "\n\n".join(b.text for b, r in zip(found, rows, strict=True) if html_blocks.is_main(node, r)) == article(page)
        return out

    words, links, flags = html_blocks.FEATURES[0:6:2], html_blocks.FEATURES[1:6:2], html_blocks.FEATURES[6:]
    assert right() == right(*flags) == len(pages)
    assert max(right(*links), right(*words, *flags)) < len(pages) / 3


def test_warc(spark, tmp_path):
    df = spark.createDataFrame([(1, "http://h/p?q", PAGE, 1), (2, None, None, 2)], "page_id long, url string, html string, block int")
    rows = warc.derivatives(warc.responses(df)).collect()
    assert Counter(r.record_type for r in rows) == {"metadata": 2, "conversion": 2}
    refers = {r.source_id: r.record_id for r in warc.responses(df).collect()}
    for r in rows:
        (back,) = warc.parsed(bytes(r.record))
        assert back["block"] == bytes(r.block) and back["WARC-Refers-To"] == refers[r.source_id] == r.refers_to and back["WARC-Block-Digest"] == warc.digest(back["block"])
        assert int(back["Content-Length"]) == r.content_length == len(r.block)
    meta = next(bytes(r.block).decode() for r in rows if r.record_type == "metadata" and r.source_id == 1)
    assert "title: T & t\r\n" in meta and "outlink: http://h/a\r\n" in meta and "http-header-content-type: text/html; charset=utf-8\r\n" in meta and f"payload-digest: {warc.digest(PAGE.encode())}" in meta
    files = warc.write_files(warc.derivatives(warc.responses(df)), f"file://{tmp_path}/w").collect()
    assert sum(f.records for f in files) == 4 and sum(len([*warc.parsed(open(f.file, "rb").read())]) for f in files) == 4
    assert warc.derivatives(warc.responses(df.limit(0))).count() == 0


def test_responses_are_read_from_archives(spark, tmp_path):
    import gzip

    page = PAGE.encode()
    chunked = b"HTTP/1.1 200 OK\r\nTransfer-Encoding: chunked\r\nContent-Encoding: gzip\r\n\r\n"
    packed = gzip.compress(page)
    chunked += b"".join(b"%x\r\n%s\r\n" % (len(packed[i : i + 100]), packed[i : i + 100]) for i in range(0, len(packed), 100)) + b"0\r\n\r\n"
    plain = b"HTTP/1.1 404 Not Found\r\nContent-Type: text/html\r\nServer: s\r\n\r\n<title>no</title><p>not here"

    def record(kind, n, block):
        return f"WARC/1.1\r\nWARC-Type: {kind}\r\nWARC-Record-ID: <urn:uuid:{n}>\r\nWARC-Target-URI: http://h/{n}\r\nWARC-Date: 2024-05-0{n}T00:00:00Z\r\nContent-Length: {len(block)}\r\n\r\n".encode() + block + b"\r\n\r\n"

    parts = [record("warcinfo", 1, b"x"), record("response", 2, chunked), record("request", 3, b"GET /"), record("response", 4, plain)]
    (tmp_path / "a.warc").write_bytes(b"".join(parts))
    (tmp_path / "b.warc.gz").write_bytes(b"".join(gzip.compress(p) for p in parts))
    for name in ("a.warc", "b.warc.gz"):
        got = {r.record_id: r for r in warc.read_responses(spark, [f"file://{tmp_path}/{name}"]).collect()}
        assert set(got) == {"<urn:uuid:2>", "<urn:uuid:4>"} and bytes(got["<urn:uuid:2>"].payload) == page and got["<urn:uuid:4>"].date == "2024-05-04T00:00:00Z"
    both = warc.read_responses(spark, [f"file://{tmp_path}/a.warc", f"file://{tmp_path}/b.warc.gz"])
    made = warc.derivatives(both).where("refers_to = '<urn:uuid:4>' and record_type = 'metadata'").collect()
    assert len(made) == 2 and "http-status-line: HTTP/1.1 404 Not Found\r\nhttp-header-content-type: text/html\r\nhttp-header-server: s\r\ntitle: no\r\n" in bytes(made[0].block).decode()
    assert warc.read_responses(spark, []).count() == 0
    (tmp_path / "c.warc").write_bytes(parts[1][:-40])
    with pytest.raises(Exception, match="shorter"):
        warc.read_responses(spark, [f"file://{tmp_path}/c.warc"]).count()


def test_top_k(spark):
    rng = np.random.default_rng(8)
    rows = [(i, [float(x) for x in np.round(rng.normal(size=6), 1)]) for i in range(300)] + [(300 + i, [0.5] * 6) for i in range(40)]
    rows += [(900, None), (901, [None] * 6), (902, [float("nan")] * 6), (903, [float("inf")] + [0.0] * 5), (None, [0.1] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    v = {i: np.floor(64 * np.float64(np.float32(e))).astype(int) for i, e in rows[:340]}
    for shard in (16384, 50):
        got = topk.exact_top_k(topk.integer_vectors(df, "vec_id", "embedding"), F.col("vec_id") % 20 == 0, 20, 7, shard).collect()
        by = {}
        for r in sorted(got, key=lambda r: r["rank"]):
            by.setdefault(r.query_id, []).append((r.vec_id, r.score))
        assert set(by) == {i for i in v if i % 20 == 0}
        for q, best in by.items():
            assert best == sorted(((i, int(v[q] @ x)) for i, x in v.items() if i != q), key=lambda p: (-p[1], p[0]))[:20]
    few = topk.exact_top_k(topk.integer_vectors(df.where("vec_id < 3"), "vec_id", "embedding"), F.col("vec_id") == 0, 20)
    assert few.count() == 2 and topk.exact_top_k(topk.integer_vectors(df.limit(0), "vec_id", "embedding"), F.lit(True), 20).count() == 0
    big = [(0, [3e38] * 2), (1, [3e38] * 2), (2, [-3e38] * 2)]
    huge = topk.exact_top_k(topk.integer_vectors(spark.createDataFrame(big, "vec_id long, embedding array<float>"), "vec_id", "embedding"), F.col("vec_id") == 0, 20).orderBy("rank").collect()
    assert [r.vec_id for r in huge] == [1, 2]


def test_permutation_and_shards(spark, tmp_path, edge):
    for n in (1, 2, 3, 17, 1000, 65537):
        slots = training_order.permuted(np.arange(n), n, 99)
        assert sorted(slots.tolist()) == list(range(n)) and (training_order.permuted(slots, n, 99, back=True) == np.arange(n)).all()
    assert (training_order.permuted(np.arange(1000), 1000, 1) != training_order.permuted(np.arange(1000), 1000, 2)).any()
    rows = training_order.token_stream(training_order.in_id_order(edge), queries.byte_bpe(), 32)
    ordered = training_order.training_order(rows, 32, 5, 64, shard_slots=7).cache()
    index = training_order.write_shards(ordered, f"file://{tmp_path}/s", 64, 5, 7)
    want = {r.slot: bytes(r.ids).ljust(64, b"\0") for r in ordered.collect()}
    assert index.count() == len(want) and dict(training_order.read_slots(f"file://{tmp_path}/s")) == want
    assert [s for s, _ in training_order.read_slots(f"file://{tmp_path}/s", 5, 20)] == list(range(5, 20))
    back = training_order.read_shards(index, f"file://{tmp_path}/s").collect()
    assert {r.slot: bytes(r.ids) for r in back} == {r.slot: bytes(r.ids) for r in ordered.collect()} and all(r.byte_offset == r.slot % 7 * 64 and r.shard == r.slot // 7 for r in back)
    flat = [x for r in ordered.orderBy("sequence").collect() for x in np.frombuffer(r.ids, "<u2").tolist()]
    each = tokens.token_pieces(edge, queries.byte_bpe(), 1 << 20, with_ids=True).collect()
    each.sort(key=lambda r: (r.doc_id is not None, r.doc_id))
    assert flat == [x for r in each for x in np.frombuffer(r.ids, "<u4").tolist()] and [r.tokens for r in ordered.orderBy("sequence").collect()][:-1] == [32] * (len(want) - 1)
    starts = np.cumsum([0] + [r.length for r in each])
    owner = lambda at: each[int(np.searchsorted(starts, at, side="right")) - 1].doc_id
    assert all(r.first_doc == owner(32 * r.sequence) for r in ordered.collect())
    with open(f"{tmp_path}/s/shard-00000000.bin", "r+b") as f:
        f.write(b"\xff\xff")
    with pytest.raises(Exception, match="damaged"):
        training_order.read_shards(index, f"file://{tmp_path}/s").collect()
    with pytest.raises(ValueError, match="stride"):
        training_order.training_order(rows, 32, 5, 63)
    with pytest.raises(Exception, match="does not fit 1 bytes"):
        training_order.token_stream(training_order.in_id_order(edge), queries.byte_bpe(), 32, id_bytes=1).count()
    empty = training_order.training_order(training_order.token_stream(training_order.in_id_order(edge.limit(0)), queries.byte_bpe(), 32), 32, 5, 64)
    assert training_order.write_shards(empty, f"file://{tmp_path}/e", 64, 5).count() == 0 and [*training_order.read_slots(f"file://{tmp_path}/e")] == []


def test_training_order_is_that_of_the_files_however_they_are_split(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    docs.repartition(3).write.option("parquet.block.size", 8192).option("parquet.page.row.count.limit", 5).parquet(f"{tmp_path}/d")
    table = spark.read.parquet(f"{tmp_path}/d")
    made, tasks = [], []
    for settings in ({"spark.sql.files.minPartitionNum": "1"}, {"spark.sql.files.maxPartitionBytes": "16k", "spark.sql.files.openCostInBytes": "1"}):
        for k, v in settings.items():
            spark.conf.set(k, v)
        stream = training_order.token_stream(training_order.in_file_order(spark.read.parquet(f"{tmp_path}/d")), queries.byte_bpe(), 256)
        tasks.append(stream.rdd.getNumPartitions())
        made.append(training_order.training_order(stream, 256, 3).orderBy("sequence").collect())
        for k in settings:
            spark.conf.unset(k)
    one = made[0]
    assert tasks[0] < tasks[1] and made[0] == made[1]
    rows = table.select("_metadata.file_path", "_metadata.row_index", "doc_id", "text").orderBy("file_path", "row_index").collect()
    data, offsets = text.buffers(pa.array([r.text for r in rows]))
    ids, to = tokens.with_end(*tokens.tokenizer(queries.byte_bpe(), added=True).encode(data, offsets), 0)
    assert np.array_equal(np.concatenate([np.frombuffer(r.ids, "<u2") for r in one]), ids)
    assert all(r.first_doc == rows[int(np.searchsorted(to, 256 * r.sequence, side="right")) - 1].doc_id for r in one)


def test_pieces_remembered_by_a_tokenizer_are_bounded(monkeypatch):
    monkeypatch.setattr(tokens, "CACHE_PIECES", 1000)
    monkeypatch.setattr(tokens, "CACHE_IDS", 3000, raising=False)
    rng = random.Random(3)
    made, plain = tokens.PieceTokenizer(queries.byte_bpe(), added=True), tokens.PieceTokenizer(queries.byte_bpe(), added=True).tokenizer
    # 300 new words a call, some of the call before; then texts that no place cuts, one piece each.
    calls = [[f"{words(rng, 100)} w{k} w{k - 1} {words(rng, 50)}", "", f"w{k}"] for k in range(20)] + [["".join(chr(0x4E00 + rng.randrange(20000)) for _ in range(200)) for _ in range(3)] for _ in range(20)]
    most = 0
    for call in calls:
        ids, to = made.encode(*text.buffers(pa.array(call)))
        assert [ids[a:b].tolist() for a, b in zip(to[:-1], to[1:], strict=True)] == [e.ids for e in plain.encode_batch(call, add_special_tokens=False)]
        assert made.count <= 1000 and len(made.known.keys) <= 1 << 16
        most = max(most, len(ids))
        assert made.filled <= 3000 + most


def test_training_order_keeps_one_python_worker_a_task(spark, tmp_path, edge):
    status = spark._jsparkSession.sharedState().statusStore()
    begun = status.executionsCount()
    assert queries.op6_training_order(spark, SF).count() > 0
    plans = [e.physicalPlanDescription() for e in (status.executionsList().apply(k) for k in range(begun, status.executionsCount()))]
    # The tree of each plan as it ran, from the last step to the first: between two exchanges lies what one task does.
    stages = [part for plan in plans for part in re.split("Exchange", plan.split("== Initial Plan ==")[0].split("\n\n")[0])]
    assert sum(part.count("MapInArrow") for part in stages) >= 4 and max(part.count("MapInArrow") for part in stages) == 1

    rows = training_order.token_stream(training_order.in_id_order(edge), queries.byte_bpe(), 32)
    two = training_order.write_shards(training_order.training_order(rows, 32, 5, 64, shard_slots=7), f"file://{tmp_path}/two", 64, 5, 7)
    one = training_order.write_training_order(rows, f"file://{tmp_path}/one", 32, 5, 64, shard_slots=7)
    assert one.schema == two.schema and sorted(one.collect()) == sorted(two.collect())
    assert dict(training_order.read_slots(f"file://{tmp_path}/one")) == dict(training_order.read_slots(f"file://{tmp_path}/two"))
    empty = training_order.token_stream(training_order.in_id_order(edge.limit(0)), queries.byte_bpe(), 32)
    assert training_order.write_training_order(empty, f"file://{tmp_path}/e", 32, 5).count() == 0 and [*training_order.read_slots(f"file://{tmp_path}/e")] == []
    with pytest.raises(ValueError, match="stride"):
        training_order.write_training_order(rows, f"file://{tmp_path}/s", 32, 5, 63)


def words(rng, n):
    return " ".join(f"{rng.choice('abcdefgh')}{rng.randrange(10**6)}" for _ in range(n))


def test_substrings(spark, edge):
    rng = random.Random(12)
    passage, para = words(rng, 55), words(rng, 80)
    near = para.split()
    near[40] = "changed"
    rows = [(i, f"{words(rng, 30)} {passage} {words(rng, 25)}\n{words(rng, 50)}") for i in range(6)]
    rows += [(10, f"{words(rng, 45)}\n{para}\nend"), (11, f"{' '.join(near)}\n{words(rng, 45)}")] + [(20 + i, words(rng, 200)) for i in range(5)]
    got = {r.doc_id: r for r in paragraphs.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[i].removed_words == 0 and got[i].text == t for i, t in rows if i in (0, 10) or i >= 20)
    assert all(got[i].removed_words == 55 and passage not in got[i].text for i in range(1, 6))
    assert "changed" not in got[11].text and got[11].removed_words == 80
    for i, t in rows:
        raw, s = t.encode(), got[i].removed_spans
        kept = b"".join(raw[a:b] for a, b in zip([0, *s[1::2]], [*s[::2], len(raw)], strict=True))
        assert kept.decode() == got[i].text
    out = paragraphs.dedup_substrings(edge).collect()
    assert len(out) == len(ROWS) and sum(r.text is None for r in out) == 1
    assert paragraphs.dedup_substrings(edge.limit(0)).count() == 0
    assert paragraphs.bands_for(0.995, 0.75, 3) == 10


def test_passages_go_from_end_to_end(spark):
    rng = random.Random(31)
    rows, want = [], {}
    for k, n in enumerate([23, 24, 30, 50, 55, 60, 100] * 4):
        passage = words(rng, n)
        before, after = rng.randrange(30), rng.randrange(30)
        rows += [(10 * k, f"{words(rng, 40)} {passage} {words(rng, 40)}"), (10 * k + 1, f"{words(rng, before)} {passage} {words(rng, after)}".strip())]
        want[10 * k + 1] = n, " ".join(w for w in rows[-1][1].split() if w not in passage.split())
    # Both halves of a passage have owners of their own; a changed word between two passages stays; a stretch of 19 words does too.
    a, b, c, d, few = words(rng, 40), words(rng, 40), words(rng, 30), words(rng, 30), words(rng, 19)
    rows += [(900, f"{words(rng, 9)} {a} {words(rng, 9)}"), (901, f"{b} {words(rng, 9)}"), (902, f"{a} {b} z"), (910, f"{c} one {d}"), (911, f"{c} two {d}"), (920, f"{few} x"), (921, f"y {few}")]
    rows += [(930, "w " * 3000), (931, "w " * 4000), (940, "last")]
    want |= {902: (80, "z"), 911: (60, "two"), 921: (0, f"y {few}"), 931: (4000, "")}
    got = {r.doc_id: r for r in paragraphs.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string"), min_words=10**6).collect()}
    assert {i: (got[i].removed_words, " ".join(got[i].text.split())) for i in want} == want
    assert all(got[i].removed_words == 0 and got[i].text == t for i, t in rows if i not in want)


def test_substrings_of_the_table_by_plain_rules(spark):
    """All lines of 20 words by all pairs, then all runs of words by plain dictionaries: nothing but runs of 20 words that an earlier document has is cut, and all those of 23."""
    from .brute import shingles

    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    lines = {(i, n): shingles(x) for i, t in docs.items() for n, x in enumerate(t.split("\n")) if len(WORD.findall(x)) >= 20}
    by, shared, parent = {}, Counter(), {k: k for k in lines}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for k, own in lines.items():
        for x in own:
            by.setdefault(x, []).append(k)
    for keys in by.values():
        shared.update((a, b) for n, a in enumerate(keys) for b in keys[n + 1 :])
    for (a, b), n in shared.items():
        if 100 * n >= 75 * (len(lines[a]) + len(lines[b]) - n):
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    gone = {k for k in lines if find(k) != k}
    stretches = {}  # words with their places, cut at lines that go
    dead = {}
    for i, t in docs.items():
        at, run = 0, []
        for n, x in enumerate(t.split("\n")):
            w = [y.translate(ASCII_LOWER) for y in WORD.findall(x)]
            if (i, n) in gone:
                dead.setdefault(i, set()).update(range(at, at + len(w)))
                stretches.setdefault(i, []).append(run)
                run = []
            else:
                run = run + [(at + k, y) for k, y in enumerate(w)]
            at += len(w)
        stretches.setdefault(i, []).append(run)

    def covered(width):
        first, out = {}, {}
        for i in sorted(stretches):
            for run in stretches[i]:
                for k in range(len(run) - width + 1):
                    gram = tuple(y for _, y in run[k : k + width])
                    if first.setdefault(gram, i) != i:
                        out.setdefault(i, set()).update(p for p, _ in run[k : k + width])
        return out

    least, most = covered(23), covered(20)
    got = {r.doc_id: r for r in paragraphs.dedup_substrings(spark.read.parquet(f"{SF}/documents.parquet")).collect()}
    assert len(gone) > 10 and sum(map(len, least.values())) > 100
    for i, t in docs.items():
        raw, spans = t.encode(), got[i].removed_spans
        out, at = set(), 0
        for n, m in enumerate(re.finditer(rb"[^\x20\x09-\x0D]+", raw)):
            if any(a <= m.start() < b for a, b in zip(spans[::2], spans[1::2], strict=True)):
                out.add(n)
        assert len(out) == got[i].removed_words and dead.get(i, set()) <= out
        assert least.get(i, set()) <= out <= most.get(i, set()) | dead.get(i, set()), i


def test_winnowing_meets_every_window():
    rng = np.random.default_rng(1)
    for width in (1, 4, 16, 64):
        for sizes in ((1,), (5, 0, 16, 17), (200,), (3, 64, 65, 0, 150)):
            to = np.append(0, np.cumsum(sizes))
            h = rng.integers(0, 50, to[-1]).astype(np.uint64) << np.uint64(40)
            at = text.least_of(h, to, width)
            assert (np.diff(at) > 0).all()
            for a, b in zip(to[:-1], to[1:], strict=True):
                own = set(at[(at >= a) & (at < b)].tolist())
                assert all(any(x in own and h[x] == h[i : min(i + width, b)].min() for x in range(i, min(i + width, b))) for i in range(a, max(a + (b > a), b - width + 1)))
                assert all(any(h[x] == h[max(a, i) : min(b, i + width)].min() for i in range(max(a, x - width + 1), x + 1)) for x in own)


def test_set_hashes_and_lines():
    rng = np.random.default_rng(3)
    values, to = rng.integers(0, 9, 60).astype(np.uint64), np.array([0, 0, 7, 7, 30, 60])
    n, h1, h2 = text.set_hashes(values, to)
    assert n.tolist() == [len(set(values[a:b].tolist())) for a, b in zip(to[:-1], to[1:], strict=True)]
    again = text.set_hashes(np.concatenate([values[::-1], values]), np.array([0, 60, 120]))
    assert all(x[0] == x[1] for x in again) and h1[0] == h2[0] == 0
    texts = ["", "a b\n\nc\n", "\n", "x", "", "p q\nr"]
    data, offsets = text.buffers(pa.array(texts))
    w = text.Words(data, offsets)
    lines = paragraphs.Lines(w)
    got = {}
    for k, (d, i) in enumerate(zip(lines.doc.tolist(), lines.number.tolist(), strict=True)):
        got[d, i] = [w.data[s:e].tobytes().decode() for s, e in zip(w.starts[lines.first[k] : lines.first[k + 1]], w.ends[lines.first[k] : lines.first[k + 1]], strict=True)]
    want = {(d, i): line.split() for d, t in enumerate(texts) for i, line in enumerate(t.split("\n"))}
    assert {k: v for k, v in got.items() if v} == {k: v for k, v in want.items() if v}


def test_large_ids_many_lines_and_repeated_ids(spark):
    """Against brute force: lines and passages, with ids to 2^62, lines beyond 2^20, rows that share an id, rows without one."""
    rng = random.Random(44)
    a, b, c, d = (words(rng, 30) for _ in range(4))
    near = c.split()
    near[1] = "other"
    rows = [(2**62, f"{a}\n{words(rng, 25)}"), (2**62 + 5, f"x\n{a}"), (2**45 + 6, f"{b}\ny z"), (6, f"q\n{b}\nr"), (7, "n\n" * (1 << 20) + f"{c}\nlast"), (8, f"{' '.join(near)}\nz"), (None, a), (None, b)]
    rows += [(9, f"{d} end"), (9, f"start {d}"), (9, f"start {d}"), (9, "nothing of it"), (-5, f"{words(rng, 40)}"), (10, None)]
    got = Counter((r.doc_id, r.text, r.removed_words) for r in paragraphs.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    gone = {1: "x\n", 2: "y z", 5: "z"}
    want = Counter()
    for i, (k, t) in enumerate(rows):
        want[k, gone.get(i, t), 30 if i in gone else 0] += 1
    shared = [x for x in got if x[0] == 9]
    assert {x: n for x, n in got.items() if x[0] != 9} == {x: n for x, n in want.items() if x[0] != 9}
    # Of the two texts of id 9 one keeps the passage; equal rows are cut alike.
    assert sum(got[x] for x in shared) == 4 and sorted({d in x[1] for x in shared if "nothing" not in x[1]}) == [False, True] and (9, "nothing of it", 0) in shared


def test_a_passage_of_a_removed_line_is_kept_once(spark):
    """Document 2's first line goes as a near copy; what only it and document 3 have stays in document 3."""
    rng = random.Random(45)
    line = words(rng, 200).split()
    own = words(rng, 24)
    rows = [(1, " ".join(line)), (2, f"{' '.join(line[:100])} {own} {' '.join(line[100:])}\n{words(rng, 9)}"), (3, f"{words(rng, 30)} {own} {words(rng, 30)}")]
    got = {r.doc_id: r for r in paragraphs.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1].removed_words == got[3].removed_words == 0 and got[2].removed_words == 224


@pytest.mark.parametrize("name", ["op5_source_mixing", "op7_line_frequency", "op9_exact_top_k"])
def test_sql_twins(spark, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings"):
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = queries.queries()[name](spark, SF)
    cols = sorted(df.columns)
    assert sorted(map(str, (tuple(r) for r in df.select(*cols).collect()))) == sorted(map(str, con.sql(queries.oracle_sql()[name]).select(*cols).fetchall()))


def test_pipeline(spark):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES][1] == "MinHash near-dedup"
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    before = docs.count()
    good = corpus_pipeline.STAGES[0][1](spark, docs, SF)
    assert good.columns == docs.columns and good.count() < before
    one = text.written(corpus_pipeline.STAGES[1][1](spark, good, SF), "t")
    assert one.columns == docs.columns and one.select("doc_id").distinct().count() == one.count()
    cut = text.written(corpus_pipeline.STAGES[2][1](spark, one, SF), "t")
    assert cut.columns == docs.columns and cut.count() == one.count()
    mixed = corpus_pipeline.STAGES[3][1](spark, cut, SF)
    want = {r.doc_id: r.copies for r in mixing.mix_sources(cut).collect() if r.copies}
    assert {r.doc_id: r["count"] for r in mixed.groupBy("doc_id").count().collect()} == want
    packed = corpus_pipeline.STAGES[4][1](spark, mixed, SF).collect()
    assert len({(r.sequence_id, r.offset) for r in packed}) == len(packed)


def test_near_duplicate_stage_keeps_every_text(spark):
    import corpus_pipeline

    t, u, v = (" ".join(f"{x}{k}" for k in range(40)) for x in "tuv")
    near = t.replace("t20", "else")
    rows = [(1, t), (5, t), (5, u), (5, near), (6, v), (6, v), (None, t), (None, None), (7, ""), (7, ""), (8, None), (9, near)]
    docs = spark.createDataFrame([(i, x, "en", "s", 1) for i, x in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = Counter((r.doc_id, r.text) for r in corpus_pipeline.STAGES[1][1](spark, docs, SF).collect())
    assert got == Counter([(1, t), (5, u), (6, v), (None, t), (None, None), (7, ""), (7, ""), (8, None)])


def test_mixed_rows_without_ids_are_taken_as_often_as_planned(spark):
    import corpus_pipeline

    rows = [(None if i % 2 else 7, " ".join([f"w{i % 20}"] * (i % 20 + 1)), "en", "ab"[i % 4 > 1], i) for i in range(44)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    want = Counter()
    for r in mixing.mix_sources(docs).collect():
        want[r.doc_id, r.source, r["size"]] += r.copies
    got = corpus_pipeline.STAGES[3][1](spark, docs, SF).collect()
    assert Counter((r.doc_id, r.source, len(r.text.split())) for r in got) == +want
    assert max(Counter(r.n_chars for r in got).values()) <= 2
