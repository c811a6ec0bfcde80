from __future__ import annotations

import base64
import binascii
import hashlib
import zlib

import numpy as np
import pytest
from compare import same

from blockvar.llm import html_text, language_id, packing, piece_transducer, quality_rules, warc
from blockvar.llm.queries import ORACLES, QUERIES


@pytest.fixture(scope="module")
def docs(spark, data):
    return spark.read.parquet(f"{data}/documents.parquet")


# SentencePiece


def test_pieces_equal_the_library(docs):
    import sentencepiece

    texts = [r["text"] for r in docs.select("text").limit(300).collect()]
    texts += ["  a  b\tc\nﬁ  ", "", "\n\n x", "日本語 text 😀▁z", "a" * 3000, " " * 50 + "b", "aaa aaaa ==== ---- 1234567 <s> <0x41> </s>"]
    ours, theirs = piece_transducer.compile_model(piece_transducer.default_model()), sentencepiece.SentencePieceProcessor(model_file=piece_transducer.default_model())
    for t in texts:
        ids = ours.encode(t)
        assert ids == theirs.encode(t) and ours.decode(ids) == theirs.decode(ids)


def test_unigram_path_is_the_shortest():
    pieces = ["<unk>", "▁", "a", "b", "ab", "▁a", "ba", "bab"]
    machine = piece_transducer.PieceTransducer(pieces, [0, -2.0, -1.5, -1.4, -2.1, -3.0, -2.2, -3.3], ["unknown"] + ["normal"] * 7, False)

    def best(text):
        if not text:
            return 0.0, ()
        found = [(w - machine.scores[machine.ids[p]], (machine.ids[p], *rest)) for p in machine.ids if text.startswith(p) for w, rest in [best(text[len(p) :])] if w < 1e9]
        return min(found, default=(1e9, ()))

    for text in ("abab", "babab", "aabba"):
        ids = machine.encode(text)
        assert sum(-machine.scores[i] for i in ids) == pytest.approx(best("▁" + text)[0])
    assert machine.encode("z")[-1] == 0


@pytest.mark.parametrize("rule", ["nfkc", "nmt_nfkc", "nfkc_cf", "identity"])
@pytest.mark.parametrize("flags", [(True, True), (True, False), (False, True), (False, False)])
def test_normaliser_equals_the_library(rule, flags):
    import sentencepiece

    prefix, squeeze = flags
    theirs = sentencepiece.SentencePieceNormalizer(rule_name=rule, add_dummy_prefix=prefix, remove_extra_whitespaces=squeeze, escape_whitespaces=True)
    ours = piece_transducer.Normaliser(theirs.serialized_normalizer_spec())
    for text in ("\ufb01 x  \u2167 \u00c4\u0301 \uff21\uff22", "  lead and trail  ", "", " ", "\u3000wide\u3000", "A\tB\u200bC\r\n", "\uac00\u1100\u1161 \U0001f600", "e\u0301" * 5):
        assert ours(text) == theirs.normalize(text), text


def test_piece_query(spark, data, docs, odd_docs):
    """Ids of the whole table equal the library's."""
    import sentencepiece

    theirs = sentencepiece.SentencePieceProcessor(model_file=piece_transducer.default_model())
    texts = {r["doc_id"]: r["text"] or "" for r in docs.select("doc_id", "text").collect()}
    for r in QUERIES["op5_sentencepiece"](spark, data).collect():
        ids = theirs.encode(texts[r["doc_id"]])
        assert r["round_trip"] and r["n_ids"] == len(ids) and r["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        assert r["decoded_sha256"] == hashlib.sha256(theirs.decode(ids).encode()).hexdigest()
    got = {r["doc_id"]: r["text"] for r in piece_transducer.decode_pieces(piece_transducer.encode_pieces(odd_docs)).collect()}
    assert got[None] == "" and got[1] == "" and got[2**60 + 1] == "été à l'école 日本 😀\r\nx"
    assert piece_transducer.piece_table(odd_docs.limit(0)).count() == 0


# HTML

PAGES = [
    ("<p>a<p>b <b>c</b>  d", "a\n\nb c d"),
    ("<ul><li>x<li>y<ol start=3><li>q<li>r</ol></ul>z", "- x\n- y\n\n  3. q\n  4. r\n\nz"),
    ("<table><tr><th>H<th>Long head<tr><td>1<td>2<tr><td colspan=2>both sides of it</table>", "H  Long head\n1  2\nboth sides of it"),
    ("a<div hidden>no</div><script>var x='<p>';</script><style>p{}</style><!-- c --><span style='display: none'>no</span>b", "ab"),
    ("<pre> k\n   l &lt;</pre>m", " k\n   l <\n\nm"),
    ("a < b &amp; c<br>d<title>t</title>", "a < b & c\nd"),
    ("<head><title>no</title></head><h1>yes</h1>text", "yes\n\ntext"),
    ("<dl><dt>t<dd>d</dl><blockquote>q</blockquote>", "t\n  d\n\n  q"),
    ("</p></div>stray", "stray"),
    ("<a href='x>y'>link</a><img alt=no>", "link"),
    ("", ""),
]


@pytest.mark.parametrize("page,text", PAGES)
def test_layout(page, text):
    assert html_text.visible_text(page) == text


def test_deep_and_broken_pages():
    assert html_text.visible_text("<div>" * 5000 + "x" + "</div>" * 10) == "x"
    assert html_text.visible_text("<p <b>x") != "" and html_text.visible_text("<!-- open") == ""


MORE_PAGES = [
    ("<table><tr><td rowspan=2>A<td>B<tr><td>C<td>D</table>", "A  B\n   C  D"),
    ("<table><tr><td>a<td rowspan=3 colspan=2>wide<td>z<tr><td>b<td>y<tr><td>c</table>", "a  wide  z\nb" + " " * 8 + "y\nc"),
    ("<table><form><tr><td>Hello</td></tr></form></table>", "Hello"),
    ("<table><div>x</div><tr><td>a</table>", "x\na"),
    ("<table>text<tr><form><td>b</form></table>", "text\nb"),
    ("<select><option>one<option selected>two</select> <svg><text>pic</text></svg>", "two pic"),
    ("<select multiple><option>one<option>two</select>", "one two"),
    ("<table><tfoot><tr><td>foot<thead><tr><th>head<tbody><tr><td>body</table>", "head\nbody\nfoot"),
    ("<div>" * 210 + "<p hidden>SECRET</p>shown<p>two</div>", "shown\ntwo"),
    ("<div>" * 250 + "<span style='display:none'><span>SECRET</span>SECRET</span>shown", "shown"),
    ("<table>" + "<tr><td colspan=500>x<td>y" * 2 + "</table>", "x  y\nx  y"),
    ("before<a href='open", "before"),
    ("<a =b c>x</a><p/>y", "x\n\ny"),
]


@pytest.mark.parametrize("page,text", MORE_PAGES)
def test_tables_and_depth(page, text):
    assert html_text.visible_text(page) == text


@pytest.mark.parametrize("page", ["<a " + '"x" ' * 100_000, "<a " + '"x ' * 100_000 + ">tail", "<div>" * 50_000 + "x", "<table><tr>" + "<td>\u00e9" * 30_000, "<script " * 100_000, "<!-- " * 100_000, "<p hidden>" * 50_000, "<" * 200_000])
def test_time_is_linear(page):
    import time

    began = time.time()
    html_text.visible_text(page)
    assert time.time() - began < 8


def plain_words(page):
    """Words of a page by the library's parser: another reading of what is visible, without layout."""
    from collections import Counter
    from html.parser import HTMLParser

    class Words(HTMLParser):
        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.out, self.hidden, self.lists = [], [], []

        def handle_starttag(self, tag, attrs):
            a = dict(attrs)
            if tag in html_text.VOID:
                self.out.append("\n" if tag in ("br", "hr") else "")
                if tag == "input" and a.get("type", "text") in ("text", "submit", "button") and not self.hidden:
                    self.out.append(a.get("value") or "")
                return
            if self.hidden or html_text.unseen(tag, {k: v or "" for k, v in attrs}):
                self.hidden.append(tag)
                return
            if tag in ("ul", "ol"):
                self.lists.append([tag, int(a.get("start", 1))])
            if tag in html_text.BLOCK:
                self.out.append("\n")
            if tag == "li":
                kind, n = self.lists[-1] if self.lists else ("ul", 0)
                self.out.append("- " if kind == "ul" else f"{n}. ")
                if self.lists:
                    self.lists[-1][1] += 1

        def handle_endtag(self, tag):
            if self.hidden:
                if tag == self.hidden[-1]:
                    self.hidden.pop()
                return
            if tag in ("ul", "ol") and self.lists:
                self.lists.pop()
            if tag in html_text.BLOCK:
                self.out.append("\n")

        def handle_data(self, data):
            if not self.hidden:
                self.out.append(data)

    words = Words()
    words.feed(page)
    words.close()
    return Counter("".join(words.out).split())


def test_page_query(spark, data, odd_pages):
    """Exactly the words that another parser finds visible, list marks included."""
    from collections import Counter

    rows = {r["page_id"]: r for r in QUERIES["op6_html_text"](spark, data).collect()}
    pages = spark.read.parquet(f"{data}/pages.parquet").collect()
    assert len(rows) == len(pages)
    for r in pages:
        got = rows[r["page_id"]]
        assert Counter(got["text"].split()) == plain_words(r["html"] or "")
        assert got["text_sha256"] == hashlib.sha256(got["text"].encode()).hexdigest() and got["n_chars"] == len(got["text"])
    assert html_text.text_table(odd_pages).count() == 8 and html_text.text_table(odd_pages.limit(0)).count() == 0


# Quality rules


def test_quality_equals_sql(spark, data, duck, odd_docs):
    assert same(QUERIES["op7_quality_rules"](spark, data), duck.sql(ORACLES["op7_quality_rules"]))
    got = {(r["doc_id"] or -1): r for r in quality_rules.quality_rules(odd_docs).collect()}
    assert got[-1]["n_words"] == 0 and got[-1]["base_failed"] and got[3]["n_words"] == 30000
    assert quality_rules.quality_rules(odd_docs.limit(0)).count() == 0


def test_repeated_words_and_hosts(spark):
    rows = [(1, "a b c d e f a b c d e z", "bad"), (2, "a b c d e", "bad"), (3, "a a a a a a a", "bad")] + [(10 + i, " ".join(f"w{i}x{k}" for k in range(20)), "good") for i in range(30)] + [(50 + i, "short", "bad") for i in range(30)] + [(99, " ".join(f"v{k}" for k in range(20)), "bad")]
    got = {r["doc_id"]: r for r in quality_rules.quality_rules(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert [got[i]["n_repeat_words"] for i in (1, 2, 3)] == [10, 0, 7]
    assert got[10]["kept"] and not got[99]["base_failed"] and got[99]["host_failed"] and not got[99]["kept"]


# Language


def test_language(spark, data, docs, odd_docs):
    labels = {r["doc_id"]: r["lang"] for r in docs.select("doc_id", "lang").collect()}
    rows = QUERIES["op8_language_id"](spark, data).collect()
    assert all(r["held_out"] == (binascii.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in rows)
    held = [r for r in rows if r["held_out"] and labels[r["doc_id"]]]
    assert sum(r["lang_pred"] == labels[r["doc_id"]] for r in held) / len(held) > 0.97
    got = {(r["doc_id"] or -1): r for r in language_id.language_table(odd_docs).collect()}
    assert got[-1]["lang_pred"] == got[2]["lang_pred"] == "und" and got[3]["lang_pred"] in ("en", "de", "fr")
    assert language_id.keep_identified(odd_docs).columns == odd_docs.columns
    assert language_id.language_table(odd_docs.limit(0)).count() == 0


def test_foreign_and_junk_texts_are_rejected(spark, docs):
    planted = ["Kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan. " * 4, "日本語の文章はここにあります。これは長い文です。" * 6, "F37FB12C87288A64F29A7AB5EEE226" * 15, "a" * 600]
    rows = spark.createDataFrame([(-1 - k, t) for k, t in enumerate(planted)], "doc_id long, text string")
    kept = {r["doc_id"] for r in language_id.keep_identified(docs.unionByName(rows, allowMissingColumns=True)).select("doc_id").collect()}
    assert not kept & {-1, -2, -3, -4}
    assert len(kept) >= 0.96 * docs.count()


def test_gradient_is_right():
    net = language_id.ByteNetwork(["a", "b"])
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    rng = np.random.default_rng(0)
    x, y = rng.integers(0, 256, (4, 32)).astype(np.uint8), np.array([0, 1, 1, 0])

    def loss():
        h, _ = net.pooled(x)
        z = h @ net.p["out"] + net.p["bias"]
        return float((np.log(np.exp(z).sum(1)) - z[np.arange(4), y]).mean())

    g = net.gradient(x, y)
    for k in ("conv3", "out", "shift4", "bias"):
        flat, at = net.p[k].reshape(-1), int(np.abs(g[k]).argmax())
        old = flat[at]
        flat[at] = old + 1e-5
        up = loss()
        flat[at] = old - 1e-5
        down = loss()
        flat[at] = old
        assert (up - down) / 2e-5 == pytest.approx(g[k].reshape(-1)[at], rel=1e-3)


# WARC


def test_warc(spark, data, odd_pages):
    rows = [(i, f"http://x/{i}", h) for i, h in enumerate(["<p>a</p>", "b", "<p>a</p>", None, "", "c" * 3_000_000, "<p>a</p>"])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    archives = warc.write_archives(pages)
    got = {r["page_id"]: r for r in warc.read_archives(archives).collect()}
    keeper = {0: 6, 2: 6, 6: 6, 3: 4, 4: 4}
    for i, _, h in rows:
        raw = (h or "").encode()
        want = keeper.get(i, i)
        assert (got[i]["payload_bytes"], got[i]["payload_digest"]) == (len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode())
        assert (got[i]["record_type"], got[i]["refers_to"]) == (("response", None) if want == i else ("revisit", want))
    assert warc.warc_table(odd_pages).count() == 8 and warc.warc_table(odd_pages.limit(0)).count() == 0


def test_warc_query_equals_sql(spark, data, duck, tmp_path):
    import duckdb

    columns = "page_id, payload_bytes, payload_digest, record_type, refers_to"
    rows = lambda df: sorted(map(str, map(tuple, df.select(*columns.split(", ")).collect())))
    sql = f"SELECT {columns} FROM ({ORACLES['op9_warc']})"
    assert rows(QUERIES["op9_warc"](spark, data)) == sorted(map(str, duck.sql(sql).fetchall()))
    pages = spark.createDataFrame([(i, f"u{i}", h) for i, h in enumerate(["<p>a</p>", "b", "<p>a</p>", None, "", "é" * 9, "<p>a</p>"])], "page_id long, url string, html string")
    pages.coalesce(1).write.parquet(str(tmp_path / "pages.parquet"))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    assert rows(QUERIES["op9_warc"](spark, str(tmp_path))) == sorted(map(str, con.sql(sql).fetchall()))


@pytest.mark.parametrize("payloads", [[b""], [b"x"], [b"one page"] * 3, [b"<p>%d</p>" % i for i in range(20)], [b"y" * 300_000] * 9])
def test_every_archive_has_a_dictionary(payloads):
    records = [(warc.record_bytes(i, f"u{i}", p, warc.digest_of(p), None), p) for i, p in enumerate(payloads)]
    archive, offsets = warc.write_archive(records)
    raw, first = warc.archive_dictionary(archive)
    assert len(raw) >= 64 and first == offsets[0] and [r["payload"] for r in warc.read_archive(archive)] == payloads


def test_archives_have_a_dictionary_frame_and_seekable_records(tmp_path, spark):
    records = [(warc.record_bytes(i, f"u{i}", (p := f"<html><body>{'shared words of all pages ' * 20}{i}</body></html>".encode()), warc.digest_of(p), None), p) for i in range(400)]
    archive, offsets = warc.write_archive(records)
    raw, first = warc.archive_dictionary(archive)
    assert archive[:4] == b"\x5d\x2a\x4d\x18" and len(raw) > 1000 and offsets[0] == first
    assert [int(r["x-page-id"]) for r in warc.read_archive(archive)] == list(range(400))
    tail = archive[:first] + archive[offsets[399] :]
    assert next(warc.read_archive(tail))["payload"] == records[399][1]
    with pytest.raises(ValueError):
        list(warc.read_archive(archive[:-20]))
    pages = spark.createDataFrame([(1, "u", "x")], "page_id long, url string, html string")
    assert warc.save_archives(warc.write_archives(pages), str(tmp_path)) == 1 and len(list(tmp_path.glob("*.warc.zst"))) == 1


# Packing


def test_first_fit_decreasing_equals_a_plain_scan():
    rng = np.random.default_rng(2)
    sizes = rng.integers(1, 1025, 400)
    where, offset, used = packing.first_fit_decreasing(sizes)
    room, want = [], {}
    for i in np.argsort(-sizes, kind="stable"):
        k = next((k for k, r in enumerate(room) if r >= sizes[i]), None)
        if k is None:
            room.append(1024)
            k = len(room) - 1
        want[i] = (k, 1024 - room[k])
        room[k] -= sizes[i]
    assert used == len(room) and all((where[i], offset[i]) == want[i] for i in want)


def test_packing_query(spark, data, docs, odd_docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(packing.default_vocabulary())
    rows = QUERIES["op10_packing"](spark, data).collect()
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_seq.setdefault(r["sequence_id"], []).append(r)
    for d in docs.collect():
        ids = np.array([*t.encode(d["text"] or "", add_special_tokens=False).ids, 0], "<u4")
        at = 0
        for r in sorted(by_doc[d["doc_id"]], key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids) and r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            at += r["length"]
        assert at == len(ids)
    for pieces in by_seq.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 1024
    used = sum(r["length"] for r in rows)
    assert used / sum(packing.padded_length(sum(r["length"] for r in p)) for p in by_seq.values()) > 0.98
    assert packing.pack_documents(odd_docs).where("start = 0").count() == 8 and packing.pack_documents(odd_docs.limit(0)).count() == 0


def test_one_document_in_most_rows_is_spread(spark):
    rows = spark.range(6000).selectExpr("CAST(NULL AS BIGINT) AS doc_id", "'the same few words' AS text")
    found = packing.pack_documents(rows, group_pieces=500).collect()
    groups = {}
    for r in found:
        groups[r["sequence_id"] >> 32] = groups.get(r["sequence_id"] >> 32, 0) + 1
    assert len(found) == 6000 and len(groups) == 12 and max(groups.values()) < 700


def test_special_tokens_are_read_as_the_library_reads_them():
    e = packing.Encoder(packing.default_vocabulary())
    for text in ("a<|endoftext|>b", "plain text", "", "é" * 50):
        assert e.encode(text).tolist() == e.slow(text)


def test_least_score_is_of_all_held_out_documents(spark, data, monkeypatch):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    monkeypatch.setattr(language_id, "DOCS_PER_LANG", 1)  # bounds the training sample alone
    net = language_id.train_network(docs)
    rows = [r for r in docs.collect() if r["lang"] is not None and r["text"] is not None and language_id.held_out(r["doc_id"])]
    langs, scores = language_id.predict_texts(net, [r["text"].encode() for r in rows])
    right = [s for r, a, s in zip(rows, langs, scores, strict=True) if a == r["lang"]]
    assert language_id.least_score(docs, net) == pytest.approx(float(np.quantile(right, language_id.LOST_SHARE)), abs=2e-6)
