import hashlib
import html.parser
import random
import re
import time
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from isoband.llm import common, html_blocks, line_runs, mixing, perspectives, pii, piece_lattice, quality_fm, quality_rules, queries
from isoband.llm.words import WordHashes

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_words string, _row int"
ODD = [None, "", " \n\t ", "x" * 5000, "a b c " * 4000, "one two three four five six seven eight nine ten\n" * 30, "Ünïcode 𝄞 ▁ <|im_end|> é x", "\u0000nul"]


def documents(spark, texts):
    return spark.createDataFrame([(k, t, None if k % 3 == 0 else "en", None if k % 4 == 0 else f"s{k % 2}", None, "clash", 1) for k, t in enumerate(texts)], SCHEMA)


# -- quality rules --------------------------------------------------------------------------------------------


def brute_rules(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    windows = {}
    for i in range(len(words) - 7):
        windows.setdefault(tuple(words[i : i + 8]), []).append(i)
    marked = {i + d for at in windows.values() if len(at) > 1 for i in at for d in range(8)}
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(marked)


def test_quality_rules_against_brute_force(spark):
    rng = random.Random(1)
    texts = ODD + [" ".join(rng.choice("ab#|c") for _ in range(rng.randrange(60))) + "\n" * rng.randrange(3) for _ in range(40)]
    rows = quality_rules.assess(documents(spark, texts)).collect()
    assert len(rows) == len(texts)
    for r in rows:
        n, chars, symbols, dup, repeated = brute_rules(texts[r.doc_id])
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, chars, symbols, dup, repeated), texts[r.doc_id][:80]
        assert r.base_failed == (n < 20 or 100 * repeated > 30 * n) and not (r.base_failed and r.kept)
        assert r.kept == (not r.failed_rules)
    kept = quality_rules.keep_good(documents(spark, texts))
    assert kept.columns == documents(spark, []).columns and kept.count() == sum(r.kept for r in rows)
    assert quality_rules.assess(documents(spark, [])).count() == 0


# -- line runs ------------------------------------------------------------------------------------------------


def brute_runs(texts, least):
    """Longest earlier match of every start, by comparing lines; every line of a qualifying later run goes."""
    docs = [[(p, s.strip(line_runs.BLANKS)) for p, s in enumerate(t.split("\n")) if s.strip(line_runs.BLANKS)] if t is not None else [] for t in texts]
    spots = [(d, i) for d, x in enumerate(docs) for i in range(len(x))]
    gone = [set() for _ in texts]
    for d, i in spots:
        best = 0
        for e, j in spots:
            if (e, j) >= (d, i):
                break
            n = 0
            while i + n < len(docs[d]) and j + n < len(docs[e]) and docs[d][i + n][1] == docs[e][j + n][1]:
                n += 1
            best = max(best, n)
        if sum(len(docs[d][i + k][1].split()) for k in range(best)) >= least:
            gone[d] |= {docs[d][i + k][0] for k in range(best)}
    return gone


@pytest.mark.parametrize("seed,least", [(1, 6), (2, 3), (3, 10)])
def test_line_runs_against_brute_force(spark, seed, least):
    rng = random.Random(seed)
    lines = ["a", "b b", "c c c", "d d d d", "", " a "]
    texts = [None, "", "\n\n"] + ["\n".join(rng.choice(lines) for _ in range(rng.randrange(1, 14))) for _ in range(25)]
    texts += [texts[5], texts[7]]
    want = brute_runs(texts, least)
    out = line_runs.dedup(documents(spark, texts), min_words=least).collect()
    assert len(out) == len(texts)
    for r in out:
        k = r["_row"]["doc_id"]
        assert r.n_removed == len(want[k])
        assert r.text == (None if texts[k] is None else "\n".join(s for p, s in enumerate(texts[k].split("\n")) if p not in want[k]))
        assert r["_row"]["n_words"] == "clash"


def test_hot_lines_are_spread_and_runs_come_as_rows(spark, monkeypatch):
    monkeypatch.setattr(common, "HOT_ROWS", 2)
    rng = random.Random(4)
    texts = ["\n".join(rng.choice(["hot line here", "b b", "c", "", f"own {k} {j}"]) for j in range(rng.randrange(1, 14))) for k in range(25)] + [None, ""]
    want = brute_runs(texts, 4)
    out = {r["_row"]["doc_id"]: r for r in line_runs.dedup(documents(spark, texts), min_words=4).collect()}
    assert [out[k].n_removed for k in range(len(texts))] == [len(g) for g in want]
    runs = {}
    for r in line_runs.maximal_runs(documents(spark, texts), min_words=4).collect():
        lines = [(p, s) for p, s in enumerate(texts[r.doc_id].split("\n")) if r.first_line <= p <= r.last_line and s.strip()]
        assert r.n_lines == len(lines) and r.n_words == sum(len(s.split()) for _, s in lines) >= 4
        runs.setdefault(r.doc_id, set()).update(p for p, _ in lines)
    assert runs == {k: g for k, g in enumerate(want) if g}


def test_short_repeated_lines_go_when_any_length_counts(spark, sf, tmp_path):
    texts = ["hot line\n" + f"own words {k}" for k in range(6)] + ["a\nhot line\na\n\n hot line", None, ""]
    documents(spark, texts).drop("n_words", "_row").write.parquet(str(tmp_path / "documents.parquet"))
    want = brute_runs(texts, 1)
    rows = {r.doc_id: r for r in queries.queries()["op6_line_runs_any"](spark, str(tmp_path)).collect()}
    assert [rows[k].n_removed for k in range(len(texts))] == [len(g) for g in want] == [0, 1, 1, 1, 1, 1, 3, 0, 0]
    assert rows[6].text == "a\n"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{sf}/documents.parquet')")
    got = queries.queries()["op6_line_runs_any"](spark, sf)
    sql = con.execute(f"SELECT {', '.join(got.columns)} FROM ({queries.oracle_sql()['op6_line_runs_any']})").fetchall()
    assert sorted(map(repr, map(tuple, got.collect()))) == sorted(map(repr, sql))


def test_suffix_array_order_and_no_runs(spark):
    rows = [(1, i, ord(c), 0, []) for i, c in enumerate("banana")]
    positions = spark.createDataFrame(rows, "seg long, i int, x long, y long, runs array<int>")
    got = [r.i for r in line_runs.suffix_array(positions, 3).collect()]
    assert got == sorted(range(6), key=lambda i: "banana"[i:])
    assert line_runs.dedup(documents(spark, [])).count() == 0
    assert [r.n_removed for r in line_runs.dedup(documents(spark, ["just one line"])).collect()] == [0]


# -- PII ------------------------------------------------------------------------------------------------------


def plain_spans(text):
    out = [(m.start(), m.end(), "email") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [(m.start(), m.end(), "ip") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    digits = lambda s: "".join(c for c in s if c in "0123456789")
    out += [(m.start(), m.end(), "card") for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text) if 14 <= len(digits(m[0])) <= 19 and pii.luhn(digits(m[0]))]
    out += [(m.start(), m.end(), "phone") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= len(digits(m[0])) <= 15]
    return sorted(out, key=lambda s: (s[0], pii.KINDS.index(s[2])))


def test_base_spans_equal_the_plain_expressions():
    rng = random.Random(5)
    for _ in range(3000):
        text = "".join(rng.choice(["a", "b.", "@", "@x.y", "1", "22", ".", "255", "+", "+1 ", "-", " ", "(", ")", "%", "4539578763621486", "é", "_"]) for _ in range(rng.randrange(30)))
        assert pii.base_spans(text) == plain_spans(text), text
    assert pii.base_spans("a@b.c%x@d.e") == plain_spans("a@b.c%x@d.e")
    assert pii.base_spans("9" * 20000 + "." + "x" * 20000) == []


def test_patterns_find_unseen_identifiers(spark):
    hexes = [hashlib.sha1(str(k).encode()).hexdigest() for k in range(12)]
    texts = [f'some words here token = "{h}" and more {k}' for k, h in enumerate(hexes)]
    texts += ['other words token = "short-9911-key" end', "the year of 199912 was fine", None, "", "mail bob@site.org or +1 (017) 555-7713 now"]
    out = {r.doc_id: r for r in pii.extract(spark, documents(spark, texts)).collect()}
    assert len(out) == len(texts)
    assert out[12].spans == "secret:21:35" and texts[12][21:35] == "short-9911-key" and out[12].n_found == 1
    assert out[13].spans == "" and out[14].spans == "" and out[15].base_sha256 == hashlib.sha256(b"").hexdigest()
    assert out[16].n_email == 1 and out[16].n_phone == 1 and out[16].base_sha256 == hashlib.sha256(out[16].spans.encode()).hexdigest()
    assert pii.redact(texts[16], pii.base_spans(texts[16])) == "mail [EMAIL] or [PHONE] now"
    assert pii.extract(spark, documents(spark, [])).count() == 0


def brute_found(texts):
    """Spans of every text by a plain rendering of the bootstrapping: dictionaries, loops and exact fractions of counts."""
    word = re.compile(r"[^\x20\x09-\x0D]+")
    per_text = []
    for text in texts:
        spans = [(s, e, k) for s, e, k in plain_spans(text)]
        for m in re.finditer(r"[A-Za-z0-9@._%+:/=-]{4,}", text):
            s, e = m.start(), m.start() + len(m[0].rstrip(".:=/-%+"))
            if e - s >= 4 and re.search("[0-9@]", text[s:e]) and not any(a < e and s < b for a, b, _ in plain_spans(text)):
                secret = e - s >= 32 and re.fullmatch(r"[A-Za-z0-9+/_=-]{32,}", text[s:e]) and re.search("[A-Za-z]", text[s:e])
                spans.append((s, e, "secret" if secret else None))
        at = [(m.start(), m.end()) for m in word.finditer(text)]
        rows = []
        for s, e, kind in spans:
            k = next(i for i, (_, b) in enumerate(at) if b > s)
            last = next(i for i, (_, b) in enumerate(at) if b >= e)
            before = [text[slice(*at[i])] if i >= 0 else "" for i in (k - 2, k - 1)]
            rows.append((s, e, kind, (*before, text[at[k][0] : s], text[e : at[last][1]]), text[s:e]))
        per_text.append(rows)
    seeds, seen, edge = {}, {}, {}
    for rows in per_text:
        for _, _, kind, p, x in rows:
            seen[p] = seen.get(p, 0) + 1
            edge[p, x, kind] = edge.get((p, x, kind), 0) + 1
            if kind:
                seeds.setdefault((p, kind), set()).add(x)
    living = [pk for pk, xs in seeds.items() if len(xs) >= pii.MIN_SEEDS]
    total = {}
    for (w2, w1, pre, suf), _ in living:
        n = 0
        for text in texts:
            words = ["", "", *word.findall(text)]
            n += sum(words[i - 2] == w2 and words[i - 1] == w1 and len(words[i]) > len(pre) + len(suf) and words[i].startswith(pre) and words[i].endswith(suf) for i in range(2, len(words)))
        total[w2, w1, pre, suf] = max(n, seen[w2, w1, pre, suf])
    graph = {}
    for p, kind in living:
        for (q, x, k), n in edge.items():
            if q == p:
                g = graph.setdefault((p, kind, x), [0, False, True])
                g[0], g[1], g[2] = g[0] + n, g[1] or k == kind, g[2] and k is None
    trust = {}
    for (p, kind, x), (_, seed, _) in graph.items():
        trust[kind, x] = max(trust.get((kind, x), 0.0), float(seed))
    good = {}
    for _ in range(pii.ROUNDS):
        good = {(p, kind): min(1.0, sum(n * trust[kind, x] for (q, c, x), (n, _, _) in graph.items() if (q, c) == (p, kind)) / (total[p] + 1)) for p, kind in living}
        fresh = {}
        for kind, x in trust:
            mine = [(good[q, c], seed, open_) for (q, c, y), (_, seed, open_) in graph.items() if (c, y) == (kind, x)]
            miss = np.prod([max(1 - g, 1e-9) for g, _, _ in mine])
            fresh[kind, x] = 1.0 if any(m[1] for m in mine) else 1 - miss if any(m[2] for m in mine) else 0.0
        trust = fresh
    best = {}
    for (p, kind), g in good.items():
        if g >= pii.CONFIDENT:
            best[p] = max(best.get(p, (0.0, "")), (g, kind))
    out = []
    for text, rows in zip(texts, per_text):
        spans = plain_spans(text)
        spans += [(s, e, best[p][1] if p in best else kind) for s, e, kind, p, _ in rows if kind in (None, "secret") and (p in best or kind)]
        out.append(pii.written(spans))
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_found_spans_against_brute_force(spark, seed):
    rng = random.Random(seed)
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    secret = lambda: "".join(rng.choice("abcdef0123456789") for _ in range(36))
    fill = {
        "secret": secret, "email": lambda: f"u{digits(2)}@host{digits(1)}.example.com", "ip": lambda: ".".join(str(rng.randrange(256)) for _ in range(4)),
        "phone": lambda: f"+1 ({digits(3)}) 555-{digits(4)}", "word": lambda: rng.choice(["plain", "word", "of", "it"]), "code": lambda: f"id-{digits(5)}", "short": lambda: f"k{digits(3)}",
    }
    frames = [("token = ", '"', '"', "secret"), ("write to ", "<", ">", "email"), ("call him ", "", ".", "phone"), ("host is ", "[" * 70, "]" * 80, "ip"), ("seen at ", "", "", "ip")]
    texts = []
    for _ in range(160):
        before, left, right, kind = rng.choice(frames)
        kind = kind if rng.random() < 0.86 else rng.choice(list(fill))
        parts = [rng.choice(["", "some ", "a b c "]), before, left, fill[kind](), right, rng.choice(["", " end", " and " + fill["code"]()])]
        texts.append("".join(parts))
    want = brute_found(texts)
    rows = {r.doc_id: r for r in pii.extract(spark, documents(spark, texts)).collect()}
    assert [rows[k].spans for k in range(len(texts))] == want
    assert [rows[k].n_spans for k in range(len(texts))] == [len([x for x in w.split(",") if x]) for w in want]
    assert sum(rows[k].n_found for k in rows) > sum("secret" in w for w in want)


def test_rare_patterns_count_beside_many_seeds(spark, monkeypatch):
    hexes = [hashlib.sha1(str(k).encode()).hexdigest() for k in range(6)]
    texts = [f'some words here token = "{h}" and more' for h in hexes] + ['other words token = "short-9911-key" end', f"alone and apart {'9f' * 20} stays"]
    texts += ["please mail bob@site.org now " * 3500] * 20
    monkeypatch.setattr(pii, "BLOCK", 1)
    out = {r.doc_id: r for r in pii.extract(spark, documents(spark, texts)).collect()}
    assert out[6].spans == "secret:21:35" and out[6].n_found == 1
    assert out[7].spans == "secret:16:56" and texts[7][16:56] == "9f" * 20
    assert out[8].n_email == 3500 and out[8].n_found == 0


# -- pieces ---------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def lattice():
    return piece_lattice.Lattice(*piece_lattice.load_vocabulary())


def every_path(lattice, unit):
    out = []

    def walk(i, score, ids):
        if i == len(unit):
            out.append((score, tuple(ids)))
            return
        single = False
        for e in range(i + 1, len(unit) + 1):
            hit = lattice.scores.get(unit[i:e])
            if hit:
                walk(e, score + hit[0], ids + [hit[1]])
                single |= e == i + 1
        if not single:
            raw = unit[i].encode()
            walk(i + 1, score + lattice.byte_score * len(raw), ids + [lattice.first_byte + b for b in raw])

    walk(0, 0.0, [])
    return sorted(out, key=lambda x: -x[0])


def test_nbest_is_exact(lattice):
    for unit in ["▁thing", "\n", "▁hé🜁x", "▁▁▁a", "▁theandxq", "▁the.", "▁a,b"]:
        want = every_path(lattice, unit)
        assert [round(s, 9) for s, _ in lattice.nbest(unit, 6)] == [round(s, 9) for s, _ in want[:6]]
        ids, score, loss = lattice.best(unit)
        assert abs(score - want[0][0]) < 1e-9 and (len(want) == 1 or abs(loss - (want[0][0] - want[1][0])) < 1e-9)
    units = lattice.split("ab cd ef")
    sums = sorted((sum(c[0] for c in combo) for combo in __import__("itertools").product(*[every_path(lattice, u) for u in units])), reverse=True)
    assert [round(s, 6) for s, _ in lattice.encode("ab cd ef", 6)] == [round(s, 6) for s in sums[:6]]


def test_round_trip_of_odd_texts(spark, lattice):
    texts = ODD[:-1] + ["▁", "▁▁ \n▁", " lead", "trail ", "tab\tnew\r\n"]
    for t in texts:
        ranked = lattice.encode(t or "", 4)
        assert all(lattice.decode(ids) == (t or "") for _, ids in ranked) and len({tuple(i) for _, i in ranked}) == len(ranked)
    encoded = piece_lattice.encode(spark, documents(spark, texts))
    assert all(r.round_trip for r in encoded.collect()) and encoded.count() == len(texts)
    back = {r.doc_id: r.text for r in piece_lattice.decode(spark, encoded).collect()}
    assert back == {k: t or "" for k, t in enumerate(texts)}
    assert piece_lattice.encode(spark, documents(spark, [])).count() == 0


def test_one_very_long_unit_takes_linear_time(lattice):
    for text in ("a" * 300_000, "abcdefghij" * 30_000, "🜁" * 50_000, "xé" * 100_000):
        began = time.perf_counter()
        score, ids, others = lattice.segment(text, 3)
        assert lattice.decode(ids) == text and len(others) <= 2 and time.perf_counter() - began < 60


def test_runner_ups_leave_the_operator(spark, lattice):
    texts = [*ODD, "a short line", "the thing and the other thing", "x"]
    scores = lambda ids: sum(lattice.byte_score if lattice.first_byte <= i < lattice.first_byte + 256 else lattice.scores[lattice.pieces[i]][0] for i in ids)
    spelt = [piece_lattice.segmentation(k).alias(f"s{k}") for k in (1, 2, 3, 4)]
    rows = piece_lattice.encode(spark, documents(spark, texts), n=3).select("*", *spelt).collect()
    for r in rows:
        text = texts[r.doc_id] or ""
        want = [ids for _, ids in lattice.encode(text, 3)]
        got = [ids for ids in (r.s1, r.s2, r.s3, r.s4) if ids is not None]
        assert got == want and len(r.nbest_scores) == len(got) and r.s4 is None
        for ids, score in zip(got, r.nbest_scores):
            assert lattice.decode(ids) == text and abs(scores(ids) - score) < 1e-6 * max(1.0, abs(score))


# -- HTML -----------------------------------------------------------------------------------------------------


def test_html_blocks_and_labels(spark, sf):
    blocks = html_blocks.blocks_of("<body><nav><a href=x>Home</a></nav><p>a<b>b</b> &amp;\n c<p>d<script>var x='</p>'</script> < e<!-- f --></body>")
    assert [b.text for b in blocks] == ["Home", "ab & c", "d", "< e"]
    model = html_blocks.trained(120, 4)
    fresh = html_blocks.Layouts(77)
    held = [fresh.labelled() for _ in range(40)]
    right = np.concatenate([(p >= 0.5) == (y > 0.5) for p, (_, y) in zip(model.label([b for b, _ in held]), held)])
    assert right.mean() > 0.95
    pages = spark.createDataFrame([(1, None, None), (2, "u", ""), (3, "u", "<p>"), (4, "u", "<article>" + "<p>some text here. " * 3000)], "page_id long, url string, html string")
    out = {r.page_id: r for r in html_blocks.extract(spark, pages).collect()}
    assert [out[k].text for k in (1, 2, 3)] == ["", "", ""] and out[4].n_chars == len(out[4].text) > 40_000
    assert html_blocks.extract(spark, pages.where("page_id < 0")).count() == 0


class ArticleText(html.parser.HTMLParser):
    """The text inside <article> by the standard library's parser: block tags part it, white space becomes single."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.inside, self.raw, self.parts = 0, 0, [[]]

    def handle_starttag(self, tag, attrs):
        self.inside += tag == "article"
        self.raw += tag in ("script", "style")
        if tag not in html_blocks.INLINE:
            self.parts.append([])

    def handle_endtag(self, tag):
        self.inside -= tag == "article"
        self.raw -= tag in ("script", "style")
        if tag not in html_blocks.INLINE:
            self.parts.append([])

    def handle_data(self, data):
        if self.inside and not self.raw:
            self.parts[-1].append(data)

    def text(self):
        return " ".join(t for t in (" ".join("".join(p).split()) for p in self.parts) if t)


@pytest.mark.parametrize("scale", ["sf0.001", "sf0.01"])
def test_pages_against_the_article_element(spark, scale):
    pages = spark.read.parquet(f"/root/testdata/{scale}/pages.parquet")
    got = {r.page_id: r for r in queries.queries()["op4_html_blocks"](spark, f"/root/testdata/{scale}").collect()}
    assert len(got) == pages.count()
    for r in pages.collect():
        parser = ArticleText()
        parser.feed(r.html or "")
        parser.close()
        assert got[r.page_id].text == parser.text() and got[r.page_id].n_chars == len(parser.text()) and got[r.page_id].url == r.url


@pytest.mark.parametrize("unit", ['<a x="b ', "<a x='>' ", '<div x="', "<", "<!", "</p ", "<svg>", "<title>", "<div>t", "<p a=", "&", "<math>x", "<!-- "])
def test_broken_markup_takes_linear_time(unit):
    began = time.perf_counter()
    html_blocks.encode_page(html_blocks.blocks_of(unit * (1_000_000 // len(unit))))
    assert time.perf_counter() - began < 30


def test_text_of_embedded_elements_and_unknown_names(spark):
    texts = lambda page: [b.text for b in html_blocks.blocks_of(page)]
    assert texts("<p>math <math><mi>x</mi></math> here<object>alt</object><canvas>c</canvas><xmp><b>raw</b></xmp><script>no</script>z</p>") == ["math x here", "alt", "c", "<b>raw</b>", "z"]
    assert texts('a &lt; b <c d="x>y">e</c> &am<b>p;</b>') == ["a < b", "e", "&amp;"]
    assert texts("<svg><text>t</text></svg>a<svg>b") == ["a", "b"] and texts("x</div></article>y") == ["x", "y"] and texts("a <!-- b") == ["a"]
    foreign = "<div class=kopf>Startseite</div><div class=inhalt><h1>Ein Tag am See</h1><p>Wir fuhren am Morgen los und kamen gegen Mittag an, das Wasser war klar.</p><p>Am Abend kehrten wir heim.</p></div><div class=fuss>Impressum</div>"
    plain = "Just some plain text without any tag at all, a few sentences long. It goes on."
    rows = [(1, "u", foreign, "x"), (1, "u", foreign, "x"), (None, None, plain, None), (2, None, None, "y")]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = sorted(((r.page_id or 0, r.url, r.text) for r in html_blocks.extract(spark, frame).collect()), key=str)
    main = "Ein Tag am See Wir fuhren am Morgen los und kamen gegen Mittag an, das Wasser war klar. Am Abend kehrten wir heim."
    assert got == sorted([(1, "u", main), (1, "u", main), (0, None, plain), (2, None, "")], key=str)


def test_lstm_gradient():
    pages = [html_blocks.encode_page(b) for b, _ in (html_blocks.Layouts(3).labelled() for _ in range(3))]
    lengths = [int(p[0].max()) + 1 for p in pages]
    y = (np.arange(max(lengths))[None] % 2 == 0).astype(np.float32) * np.ones((3, 1), np.float32)
    loss = []
    model, state = html_blocks.Labeller(), {}
    for _ in range(40):
        loss.append(model.step(pages, lengths, y, state, 0.02))
    assert loss[-1] < 0.5 * loss[0]


# -- quality machine ------------------------------------------------------------------------------------------


def test_machine_identity_and_held_out_accuracy():
    frame = duckdb.sql("SELECT doc_id, text, quality FROM '/root/testdata/sf0.01/documents.parquet' JOIN '/root/testdata/sf0.01/labels.parquet' USING (doc_id)").fetchall()
    out = [zlib.crc32(str(r[0]).encode()) % 3 == 1 for r in frame]
    hashes = WordHashes()
    train = [r for r, o in zip(frame, out) if not o]
    m = quality_fm.fit(*quality_fm.featurise([r[1] for r in train], hashes), np.array([r[2] for r in train], np.float32), steps=80)
    test = [r for r, o in zip(frame, out) if o]
    assert np.mean((m.score([r[1] for r in test], hashes) >= 0.5) == np.array([r[2] for r in test])) > 0.95
    x = m.design(*quality_fm.featurise([test[0][1]], hashes))
    at = np.flatnonzero(x[0])
    pairs = sum(float(m.v[i] @ m.v[j]) * x[0, i] * x[0, j] for i in at for j in at if i < j)
    assert abs(m.bias + float(x[0] @ m.w) + pairs - m.margin(x)[0]) < 1e-2
    assert quality_fm.fit(np.zeros((0, 4)), np.zeros((0, 4)), np.zeros(0)).bias == 0.5


def test_machine_scores_odd_texts(spark):
    docs = documents(spark, ODD)
    labels = spark.createDataFrame([(k, k % 2, None) for k in range(8)] + [(None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    rows = quality_fm.score(spark, docs, quality_fm.train(docs, labels)).collect()
    assert len(rows) == len(ODD) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows)
    assert [r.held_out for r in rows] == [zlib.crc32(str(r.doc_id).encode()) % 3 == 1 for r in rows]
    alone = quality_fm.score(spark, docs, quality_fm.train(docs, labels.where("quality = 1"))).agg(F.min("score")).first()[0]
    none = quality_fm.score(spark, docs, quality_fm.train(docs, labels.limit(0))).agg(F.min("score"), F.max("score")).first()
    assert alone == 1.0 and tuple(none) == (0.5, 0.5)


# -- chat and mixing ------------------------------------------------------------------------------------------


def test_perspectives(spark):
    rows = [(1, 0, "system", "be kind"), (1, 1, "ann", "hi <|im_end|>"), (1, 2, "bob", None), (1, 3, None, "who"), (2, 0, "system", "alone"), (None, 0, "ann", "x"), (None, 0, "ann", "x")]
    chats = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("speaker", F.lit("clash"))
    out = {(r.conv_id, r.speaker): r for r in perspectives.rotate(chats).collect()}
    assert set(out) == {(1, "ann"), (1, "bob"), (1, "unknown"), (None, "ann")}
    r = out[1, "ann"]
    assert r.n_turns == 4 and r.n_target_turns == 1 and [r.rendered[a:b] for a, b in r.mask] == ["hi <​|im_end|>"]
    assert r.rendered.count("<|im_end|>") == 4 and "<|im_start|>assistant\nhi" in r.rendered and "user name=bob" in r.rendered
    assert len(out[None, "ann"].mask) == 2
    assert perspectives.rotate(chats.limit(0)).count() == 0


def test_learning_from_repeated_and_conflicting_labels(spark):
    texts = ["good long prose, with commas. " * 20, "x9 x9 x9 ### " * 30] * 40
    docs = documents(spark, texts)
    twice = docs.unionByName(docs.limit(5))
    rows = [(k, 1 - k % 2) for k in range(80)] + [(k, 1 - k % 2) for k in range(10)]
    labels = spark.createDataFrame(rows, "doc_id long, quality int")
    clash = labels.unionByName(spark.createDataFrame([(0, 0), (3, 1), (None, 1), (5, None), (6, 7)], "doc_id long, quality int"))
    score = lambda d, m: {r.doc_id: r.score for r in quality_fm.score(spark, d, m).collect()}
    plain = score(docs, quality_fm.train(docs, labels))
    assert all((s >= 0.5) == (k % 2 == 0) for k, s in plain.items())
    again = score(docs, quality_fm.train(docs.repartition(3), clash.repartition(5)))
    assert all((s >= 0.5) == (k % 2 == 0) for k, s in again.items())
    assert score(docs, quality_fm.train(docs, clash.where("doc_id NOT IN (0, 3)").repartition(2))) == score(docs, quality_fm.train(docs, labels.where("doc_id NOT IN (0, 3)")))
    assert quality_fm.score(spark, twice, quality_fm.train(twice, labels)).count() == 85


def test_raking_meets_the_marginals(spark):
    rng = random.Random(3)
    texts = ["word " * rng.randrange(1, 60) for _ in range(300)] + [None, ""]
    docs = documents(spark, texts).withColumn("topic", F.lit("clash"))
    want = {"source": {"s0": 0.2, "s1": 0.5, "unknown": 0.3}}
    cells = mixing.calibrate(docs, want, sweeps=12).toPandas()
    share = cells.groupby("source")["weight"].sum() / cells["weight"].sum()
    assert abs(share["s1"] - 0.5) < 0.01 and abs(cells["rate"].max() - 1.0) < 1e-12
    drawn = mixing.sample(spark, docs).toPandas()
    assert len(drawn) == len(texts) and drawn[drawn.n_tokens == 0].kept.all()
    again = mixing.sample(spark, docs.repartition(3)).toPandas()
    key = lambda f: sorted((r["doc_id"], bool(k)) for r, k in zip(f["_row"], f["kept"]))
    assert key(drawn) == key(again)
    assert mixing.sample(spark, docs.limit(0)).count() == 0


def test_raking_goes_on_until_the_marginals_are_met(spark):
    rng = random.Random(5)
    rows = [(f"s{k % 7}", f"l{k % 3}", f"t{rng.randrange(4)}", rng.randrange(1, 10_000)) for k in range(60)]
    cells = spark.createDataFrame(rows, "source string, lang string, topic string, tokens long").groupBy("source", "lang", "topic").agg(F.sum("tokens").alias("tokens"))
    state = {}
    began = time.perf_counter()
    many = mixing.rake(cells, sweeps=100, tolerance=0.0, state=state).toPandas()
    assert state["sweeps"] <= 100 and time.perf_counter() - began < 90
    few = {}
    raked = mixing.rake(cells, state=few).toPandas()
    assert few["residual"] <= mixing.TOLERANCE and few["sweeps"] < 100 and (raked.residual == few["residual"]).all()
    for frame in (many, raked):
        for d in mixing.DIMENSIONS:
            held = frame.groupby(d)["tokens"].sum() ** mixing.TEMPER
            assert (abs(frame.groupby(d)["weight"].sum() - held / held.sum()) < 1e-5).all()


def test_topics_by_stems_form_or_column(spark):
    texts = ["A License, licensed software", "software license: Algorithm", "relicense", "a | b", "", None, "x" * 900]
    docs = spark.createDataFrame([(k, t, "given" if k else None) for k, t in enumerate(texts)], "doc_id long, text string, theme string")
    tagged = docs.select("doc_id", mixing.topic_of(F.col("text")).alias("topic")).orderBy("doc_id").collect()
    assert [r["topic"] for r in tagged] == ["legal", "computing", "brief", "table", "brief", "brief", "prose"]
    given = mixing.calibrate(docs, topic_col="theme").toPandas()
    assert set(given["topic"]) == {"unknown", "given"}
    none = mixing.sample(spark, docs, {"topic": {"legal": 1.0}}).toPandas()
    assert set(none[none.kept]["topic"]) <= {"legal", "brief"} and none[(none.n_tokens == 0)].kept.all()


@pytest.mark.parametrize("name", ["op3_piece_lattice_decoded", "op6_line_runs", "op8_quality_rules", "op9_mixing", "op10_perspectives"])
def test_queries_equal_their_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    got = queries.queries()[name](spark, sf)
    columns = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(columns)} FROM ({queries.oracle_sql()[name]})").fetchall()
    assert sorted(map(repr, (tuple(r[c] for c in columns) for r in got.collect()))) == sorted(map(repr, want))


