import random
import re
import zlib

import duckdb
import numpy as np
import pytest

from relmend.llm import language, license_scan, packing, revisits, wrappers


def _base(text):
    row = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    starts, labels = [], set()
    for phrase, label in (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved")):
        p = phrase.split()
        at = [i for i in range(len(row)) if row[i : i + len(p)] == p]
        starts += at
        labels |= {label} if at else set()
    return len(row), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels))


def test_license_base_places_match_brute_force(spark, sf, docs, odd_rows):
    rows = [*odd_rows, (20, "CC-BY cc by, cc cc by"), (21, "GNU General Public License; general public license"), (22, "cc\nBy"), (23, "ALL rights reserved. All Rights; reserved"), (24, "general public"), (25, "rights reserved all")]
    frame = docs(rows)
    got = license_scan.scan_licenses(frame).collect()
    want = sorted((str(r[0]), *map(str, _base(r[1]))) for r in rows)
    assert sorted((str(r.doc_id), *(str(x) for x in (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels))) for r in got) == want
    real = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {r.doc_id: r.text for r in real.collect()}
    out = license_scan.license_digest(real).collect()
    assert all((r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == _base(texts[r.doc_id]) for r in out)
    assert all(set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1 for r in out)


def test_license_labels_need_their_key_phrases(docs):
    rows = [(1, "x y Released under the MIT License. z"), (2, "released under the license of mit"), (3, "Licensed under the Apache License, Version 2.0."), (4, "This work is licensed under the GNU General Public License, version 3."), (5, "under the version of the work")]
    got = {r.doc_id: r for r in license_scan.scan_licenses(docs(rows)).collect()}
    assert got[1].labels == "mit" and got[2].labels == "" and got[3].labels == "apache-2.0" and got[4].labels == "gpl,gpl-3.0" and got[5].labels == ""
    assert got[1].score == 1.0 and got[5].score < 0.7 and got[1].spans[0].first == 2
    assert license_scan.scan_licenses(docs([])).count() == 0


def test_whole_licence_texts_are_found_where_words_differ(docs):
    from relmend.llm.licences import TEMPLATES

    mit, bsd = TEMPLATES["mit/text"][0], TEMPLATES["bsd/2-clause"][0]
    changed = mit.replace("Software", "Program", 3).replace("documentation files", "papers and files")
    rows = [(1, f"Copyright 2020 someone\n\n{mit}\n\ncode"), (2, f"{changed}\n{bsd}"), (3, mit.replace("hereby granted", "not granted")), (4, " ".join(sorted(mit.split())))]
    got = {r.doc_id: r for r in license_scan.scan_licenses(docs(rows)).collect()}
    assert got[1].labels == "mit" and got[1].spans[0].first == 3 and got[1].score == 1.0
    assert got[2].labels == "bsd,mit" and got[3].labels == "" and got[4].labels == ""


def test_packing_round_trip(docs, odd_rows, words):
    public = pytest.importorskip("relmend._tokenizer_assets")
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(public.path("byte_bpe_50k.json"))
    whole.encode_special_tokens = True
    rows = [r for r in odd_rows if r[0] is not None and r[0] != 4] + [(100 + i, " ".join(words(1 + i * 13 % 700, i)) + " <|endoftext|> é　漢字\n\n  x") for i in range(120)]
    pieces = packing.pack_texts(docs(rows).repartition(2)).collect()
    ids, by_sequence = {}, {}
    for p in sorted(pieces, key=lambda p: (p.doc_id, p.start)):
        got = ids.setdefault(p.doc_id, [])
        assert p.start == len(got) and p.length == len(p.ids) > 0
        got += p.ids
        assert p.ids_crc32 == zlib.crc32(np.array(p.ids, "<u4").tobytes())
        by_sequence.setdefault(p.sequence_id, []).append(p)
    for i, text in ((r[0], r[1]) for r in rows):
        assert ids[i] == [*whole.encode(text or "", add_special_tokens=False).ids, 1]
    padding = 0
    for parts in by_sequence.values():
        parts.sort(key=lambda p: p.offset)
        assert [p.offset for p in parts] == np.cumsum([0, *(p.length for p in parts)])[:-1].tolist()
        n = sum(p.length for p in parts)
        assert n <= 2048 and len(parts) <= 256
        padding += 0 if n & (n - 1) == 0 else 2048 - n
    assert padding == 0 and packing.pack_texts(docs([])).count() == 0


def test_vector_bins_keep_every_limit():
    rnd = np.random.default_rng(3)
    items = [(i, int(rnd.integers(1, 900)), 1, int(rnd.integers(0, 300))) for i in range(300)]
    bins = packing.pack_examples(items, 2048, 6, 700)
    assert sorted(x for b in bins for x in b) == list(range(300))
    for b in bins:
        assert sum(items[i][1] for i in b) <= 2048 and len(b) <= 6 and sum(items[i][3] for i in b) <= 700
    lower = max(sum(x[1] for x in items) / 2048, len(items) / 6, sum(x[3] for x in items) / 700)
    assert len(bins) <= 1.2 * lower + 1 and packing.pack_examples([], 10, 1, 10) == []
    with pytest.raises(ValueError):
        packing.pack_examples([("a", 11, 1, 0)], 10, 1, 10)


def test_all_three_limits_hold_in_every_sequence(spark, words):
    rows = [(i, " ".join(words(i * 37 % 900, i)), " ".join(words(i * 53 % 700, 1000 + i))) for i in range(150)] + [(500, None, None), (501, "", " ".join(words(9000, 5))), (502, " ".join(words(9000, 6)), None)]
    frame = spark.createDataFrame(rows, "doc_id long, prompt string, answer string").repartition(2)
    pieces = packing.pack_instructions(frame, segments=5, loss_tokens=700).collect()
    bpe = packing.encoder(*packing.default_tokenizer())
    sequences, got = {}, {}
    for p in sorted(pieces, key=lambda p: (p.doc_id, p.start)):
        assert p.start == len(got.setdefault(p.doc_id, []))
        got[p.doc_id] += p.ids
        sequences.setdefault(p.sequence_id, []).append(p)
    quiet = {i: len(bpe.encode_ordinary(a or "")) for i, a, _ in rows}
    assert got == {i: [*bpe.encode_ordinary(a or ""), *bpe.encode_ordinary(b or ""), 1] for i, a, b in rows}
    for parts in sequences.values():
        parts.sort(key=lambda p: p.offset)
        n = sum(p.length for p in parts)
        assert [p.offset for p in parts] == np.cumsum([0, *(p.length for p in parts)])[:-1].tolist()
        assert len(parts) <= 5 and n <= 2048 and (n == 2048 or n & (n - 1) == 0)
        assert sum(max(0, p.start + p.length - max(p.start, quiet[p.doc_id])) for p in parts) <= 700


def test_bins_of_the_heuristic_survive():
    packer = packing.Packer(0, 1000, 64, 1000)
    rnd = np.random.default_rng(8)
    for i in range(600):
        packer.put(i, np.arange(int(rnd.integers(20, 600)), dtype=np.uint32))
    packer.flush(True)
    whole = sum(start == 0 and len(ids) == total for _, start, ids, total, _, _ in packer.out)
    full = sum(1 for q in {o[4] for o in packer.out} if sum(len(o[2]) for o in packer.out if o[4] == q) == 1000)
    assert whole >= 0.85 * 600 and full >= len({o[4] for o in packer.out}) - 10
    with pytest.raises(ValueError):
        packing.Packer(0, 10, 0, 10)


def test_segment_limit_with_tiny_documents(docs):
    pieces = packing.pack_texts(docs([(i, "") for i in range(1000)]).coalesce(1), segments=8).collect()
    sizes = {}
    for p in pieces:
        sizes[p.sequence_id] = sizes.get(p.sequence_id, 0) + 1
    assert len(pieces) == 1000 and set(sizes.values()) == {8}


def test_language_held_out_accuracy(spark, docs, odd_rows, sf):
    real = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet")
    truth = {r.doc_id: r.lang for r in real.collect()}
    out = language.language_digest(real).collect()
    assert len(out) == len(truth) and all(r.held_out == language.crc32_held_out(r.doc_id) and 0 <= r.score <= 1 for r in out)
    held = [r for r in out if r.held_out]
    assert sum(r.lang_pred == truth[r.doc_id] for r in held) >= 0.97 * len(held)
    small = {r.doc_id: r for r in language.language_digest(docs(odd_rows)).collect()}
    assert small[1].lang_pred == small[2].lang_pred == small[7].lang_pred == "und" and small[1].score == 0
    assert language.language_digest(docs([])).count() == 0
    assert language.keep_identified(docs([(1, "abc"), (2, None)])).count() == 2
    kept = {r.doc_id for r in language.keep_identified(docs([*odd_rows, (50, "hello there my friend", "en"), (51, "bonjour mon ami", "fr")])).collect()}
    assert kept == {4, 5, 6, 8, 50, 51, None}


def test_labels_that_the_text_contradicts_are_rejected(spark, words):
    rnd = random.Random(2)
    say = {"en": "the and of that with from this have they were", "de": "der die und nicht mit auf eine das sich von"}
    text = lambda l, n: " ".join(rnd.choice(say[l].split()) for _ in range(n))
    rows = [(i, text(l, 40), l, "x", 0.5) for i, l in enumerate(["en", "de"] * 60)] + [(500, text("de", 60), "en", "x", 0.5), (501, text("de", 60), None, "x", 0.5), (502, "12 34", "en", "x", 0.5), (next(i for i in range(600, 700) if language.crc32_held_out(i)), text("en", 20), "qq", "x", 0.5)]
    rows += [(1000, text("en", 30), "en", "x", 0.5)] * 50
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, lang_pred string, LANG_SCORE double")
    out = language.keep_identified(frame)
    assert out.columns == frame.columns and {r.lang_pred for r in out.collect()} == {"x"}
    assert sorted(r.doc_id for r in out.collect()) == sorted(r[0] for r in rows if r[0] not in (500, 502))
    assert len(language.training_sample(frame, language.F.lit(True), per_language=10)) <= 30


def test_penalties_make_weights_sparse_and_temperature_calibrates():
    rows = [(f"the and of {i} with that", "en") for i in range(60)] + [(f"der und die {i} mit das", "de") for i in range(60)]
    model = language.train(rows)
    assert model.predict("the dog and that cat")[0] == "en" and model.predict("die katze und der hund")[0] == "de"
    assert (model.weights == 0).mean() > 0.9 and model.temperature > 0
    assert language.train(rows, l1=1.0).weights.any() < model.weights.any() or (language.train(rows, l1=1.0).weights == 0).mean() > (model.weights == 0).mean()
    assert language.train([]).predict("abc") == ("und", 0.0) and language.train([("abc", "en")]).predict("xyz") == ("en", 1.0)


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>var t="</p>";</script></head><body><nav><ul>{menu}</ul></nav>
<!-- ad --><div class="ad">Buy</div><article><h1>Head {n}</h1>{body}<aside>side</aside><div id="comments"><p>reader</p></div></article><form><p>in</p></form><footer>&copy; x</footer></body></html>"""


def test_wrapper_extracts_the_article(spark):
    rows = []
    for n in range(12):
        body = "".join(f"<p>Para {k}\n of&amp; <b>{n}</b></p>" for k in range(1 + n % 4)) + ("<p><b>open<br><p>tail" if n % 3 == 0 else "")
        rows.append((n, "http://a.example.com/x", PAGE.format(menu="<li><a href='/'>m</a></li>" * (2 + n % 3), n=n, body=body)))
    rows += [(50, "http://b.example.com", None), (51, None, ""), (52, "http://b.example.com/q", "just text &lt;b&gt;"), (53, "http://b.example.com/r", "<div class='menu'>a</div>")]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    got = {r.page_id: r.text for r in wrappers.extract(frame).collect()}
    for n in range(12):
        want = [f"Head {n}", *[f"Para {k} of& {n}" for k in range(1 + n % 4)], *(["open", "tail"] if n % 3 == 0 else [])]
        assert got[n] == "\n".join(want)
    assert got[50] == got[51] == got[53] == "" and got[52] == "just text <b>"
    joined = {r.page_id: r.text for r in wrappers.extract(frame, broadcast_rows=0).collect()}
    assert joined == got
    assert wrappers.extract(frame.limit(0)).count() == 0
    assert {r.n_chars for r in wrappers.extract_digest(frame).collect()} == {len(t) for t in got.values()}


def test_alignment_makes_slots_options_and_groups():
    w = wrappers.Wrapper()
    for k, name in ((1, "a"), (3, "b"), (2, "c")):
        tokens = wrappers.stream(f"<div><h1>{name}</h1><ul>{'<li>x</li>' * k}</ul>{'<i>new</i>' if k == 2 else ''}</div><b>same</b>")
        w.merge(wrappers.Wrapper.of([t[0] for t in tokens], [t[1] for t in tokens]))
    shown = wrappers.pattern(w)
    assert "( li # /li )+" in shown and "( i )? ( # )? ( /i )?" in shown
    assert [x[2] for x in w.items if x[0] == "#"] == [None, "new", "same"]
    back = wrappers.Wrapper.load(w.dump())
    assert back.items == w.items and back.pages == 3


def test_streams_are_well_formed_and_keep_spaces():
    page = "<p>a <b>b</b> <i>c</i><br>d</span><ul><li>x<li>y<p>z</ul><table><tr><td>1<td>2<tr><td>3</table><div>open"
    tokens = wrappers.stream(page)
    assert wrappers.is_whole([t[0] for t in tokens])
    assert wrappers.main_text(page, wrappers.Wrapper()) == "a b c d\nx\ny\nz\n1\n2\n3\nopen"
    assert wrappers.group_of(["div"]) is None and wrappers.group_of(["/p", "p", "#"]) is None


def test_texts_are_the_templates_own_by_blocks_and_different_pages(spark):
    page = "<div><h1>T{0} of page</h1><p>Read our terms.</p><p>By <b>author {0}</b></p><p>words {0} words</p></div>"
    rows = [(n, "http://a.org/", page.format(n % 5)) for n in range(10)]  # each page twice
    rows += [(20 + n, "http://b.org/", page.format(1)) for n in range(9)]  # one page nine times
    got = {r.page_id: r.text for r in wrappers.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[n] == f"T{n % 5} of page\nBy author {n % 5}\nwords {n % 5} words" for n in range(10))
    assert all(got[20 + n] == "T1 of page\nRead our terms.\nBy author 1\nwords 1 words" for n in range(9))


def test_page_texts_are_whole(spark, sf):
    for r in wrappers.extract_digest(spark.read.parquet(f"{sf}/pages.parquet")).collect():
        assert r.n_chars == len(r.text) and r.text and "track(" not in r.text and "©" not in r.text


def _generated(rnd):
    """(host, page, text) of hosts with templates of their own, without an article element and with unlisted class names."""
    word = lambda: "".join(rnd.choice("abcdefghij") for _ in range(rnd.randrange(3, 9)))
    say = lambda n: " ".join(word() for _ in range(n))
    for h in range(6):
        notice, brand, deep = say(9), say(2), h % 3
        for n in range(30):
            parts, want = [], []
            for k in range(1 + rnd.randrange(6)):
                kind = rnd.choice("pppult")
                if kind == "p":
                    x = say(12 + rnd.randrange(30))
                    parts.append(f"<p>{x[:20]}<b>{x[20:40]}</b>{x[40:]}")
                    want.append(" ".join(x.split()))
                elif kind == "u":
                    row = [say(4) for _ in range(2 + rnd.randrange(3))]
                    parts.append("<ul>" + "".join(f"<li>{x}</li>" for x in row) + "</ul>")
                    want += row
                elif kind == "l":
                    x, y = say(5), say(6)
                    parts.append(f"<p>{x} <math><mi>{y}</mi></math> <a href='/z'>link</a></p>")
                    want.append(f"{x} {y} link")
                else:
                    x = say(7)
                    parts.append(f"<p class='share'>{x}</p>")
                    want.append(x)
            title = say(4)
            menu = "".join(f"<a href='/{k}'>{word()}</a>" for k in range(3 + rnd.randrange(4)))
            extra = f"<div class='zq{n}'><span>{brand}</span></div>" if rnd.random() < 0.3 else ""
            body = f"<div class='x{h}'>{'<div>' * deep}<h2>{title}</h2><p>{notice}</p>{''.join(parts)}{'</div>' * deep}</div>"
            yield f"h{h}.example.org", f"<html><body><div class='top'>{menu}</div><div><span>{brand}</span></div>{extra}{body}<div class='end'>{brand} {word()}</div></body></html>", "\n".join([title, *want])


def test_wrappers_find_the_text_of_generated_hosts(spark):
    rnd = random.Random(4)
    rows = [(i, f"http://{h}/{i}", page, text, h) for i, (h, page, text) in enumerate(_generated(rnd))]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string, wrapper string, _host string")
    found = [{r.page_id: r.text for r in wrappers.extract(frame.repartition(n)).collect()} for n in (1, 3, 7)]
    assert found[0] == found[1] == found[2]  # however rows are dealt
    assert sum(found[0][i] == text for i, _, _, text, _ in rows) >= 0.97 * len(rows)
    alone = {i: wrappers.main_text(page, wrappers.Wrapper()) for i, _, page, _, _ in rows}
    assert sum(alone[i] == text for i, _, _, text, _ in rows) < 0.2 * len(rows)  # without its host's wrapper a page shows no template
    out = wrappers.extract(frame, broadcast_rows=0)
    assert out.columns == [*frame.columns, "text"] and {r.page_id: r.text for r in out.collect()} == found[0]


def test_hosts_of_many_templates_are_merged_in_rounds(spark, monkeypatch):
    monkeypatch.setattr(wrappers, "GROUP_SIZE", 2)
    rows = [(n, "http://a.org/", "<body><div><p>menu</p></div><div>" + "".join(f"<{t}>{t} {n} of this page</{t}>" for k, t in enumerate(("h1", "p", "pre", "ul", "dl")) if n >> k & 1) + "</div></body>") for n in range(32)]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string")
    assert wrappers.infer(frame).count() == 1
    got = {r.page_id: r.text for r in wrappers.extract(frame.repartition(5)).collect()}
    assert sum(got[n] == "\n".join(f"{t} {n} of this page" for k, t in enumerate(("h1", "p", "pre", "ul", "dl")) if n >> k & 1) for n in range(32)) >= 30


def _records(spark, rows):
    return spark.createDataFrame(rows, "record_id long, url string, at long, status int, headers map<string,string>")


def test_revisits_resolve_to_the_latest_earlier_response(spark):
    rows = [
        (1, "http://A.com:80/x/?utm_source=f&q=1#top", 10, 200, {"etag": "1", "server": "s", "date": "d1"}), (2, "https://a.com/x/?q=1", 20, 304, {"etag": "W/1", "date": "d2", "server": "no"}),
        (3, "http://a.com/x/?q=1", 30, 200, {"etag": "2"}), (4, "http://a.com/x/?q=1", 40, 304, {"etag": "1"}), (5, "http://a.com/x/?q=1", 5, 304, {"etag": "1"}),
        (6, "http://b.com/", 1, 200, {"last-modified": "m"}), (7, "http://b.com", 9000, 304, {"last-modified": "m", "etag": "z"}), (8, "http://b.com", 9001, 304, None), (9, None, 3, 304, {"etag": "1"}), (10, "http://b.com", 1, 304, {"last-modified": "m"}),
    ]
    got = {r.record_id: r for r in revisits.resolve_revisits(_records(spark, rows)).collect()}
    assert {k: (r.refers_to, r.outcome) for k, r in got.items()} == {2: (1, "resolved"), 4: (3, "changed"), 5: (None, "orphan"), 7: (6, "resolved"), 8: (6, "changed"), 9: (None, "orphan"), 10: (None, "orphan")}
    assert got[2].headers == {"etag": "W/1", "server": "s", "date": "d2"}
    assert revisits.resolve_revisits(_records(spark, [])).count() == 0


def test_revisit_digest_matches_sql(spark, sf):
    got = revisits.revisit_digest(spark.read.parquet(f"{sf}/pages.parquet"))
    con = duckdb.connect()
    con.execute(f"create view pages as select * from '{sf}/pages.parquet'")
    want = con.execute(f"select {', '.join(got.columns)} from ({revisits.ORACLE})").fetchall()
    assert sorted(map(str, want)) == sorted(str(tuple(r)) for r in got.collect())
