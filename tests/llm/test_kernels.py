"""Kernels of the pipeline operators against brute force, without Spark."""

import hashlib
import math
import random
import time
import zlib
from html import unescape

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from closegroups.llm import decontam, html, langid, media, neardup, packing, substrings, toxicity

WORDS = st.lists(st.sampled_from("a b c dd ee f".split()), max_size=60)


@given(st.text(max_size=700))
@settings(max_examples=60, deadline=None)
def test_media_round_trip(text):
    payload = media.as_payload(text)
    assert payload.rstrip(b"\xff") == text.encode("utf-8", "surrogatepass") and len(payload) % 576 == 0 and payload
    data = media.to_png(payload)
    assert media.from_png(data) == payload
    assert media.png_header(data[:33]) == (576, len(payload) // 576, 8)


def test_media_damage_is_seen():
    data = bytearray(media.to_png(media.as_payload("x")))
    data[60] ^= 1
    with pytest.raises(ValueError):
        media.from_png(bytes(data))


def test_encoder_equals_tokenizers_library():
    from closegroups import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    encoder, plain = packing.Encoder(), packing.Encoder(special=False)
    assert encoder.ids("<|endoftext|>").tolist() == [50256, 0]
    for text in ("<|endoftext|><|endoftext|>", " <|endoftext|>\nx", "<|endoftext", "", " ", "Hello  world\n\n x", "été ñ 漢字 🎉", "it's <|endoftext|> here", "a" * 3000, "\t\r\n mixed   spaces "):
        t.encode_special_tokens = False
        assert encoder.ids(text).tolist() == [*t.encode(text, add_special_tokens=False).ids, 0]
        t.encode_special_tokens = True
        assert plain.ids(text).tolist() == [*t.encode(text, add_special_tokens=False).ids, 0]


@given(WORDS, st.lists(st.lists(st.sampled_from("a b c dd ee f".split()), min_size=0, max_size=14), min_size=1, max_size=4))
@settings(max_examples=150, deadline=None)
def test_wu_manber_equals_brute_force(words, items):
    found = decontam.windows_of([(str(i), " ".join(x)) for i, x in enumerate(items)], 3)
    hit, seen = set(), set()
    windows = [(i, x[s : s + 3]) for i, x in enumerate(items) for s in range(max(1, len(x) - 2) if x else 0)]
    for i, w in windows:
        for s in range(len(words) - len(w) + 1):
            if words[s : s + len(w)] == w:
                hit.update(range(s, s + len(w)))
                seen.add(str(i))
    text = b" %b " % " ".join(words).encode() if words else b""
    n, got = decontam.hit_words(text, decontam.searchers(list(found))) if found else (0, ())
    assert n == len(hit) and {i for p in got for i in found[p]} == seen


def test_word_form_of_decontamination():
    assert decontam.words_of("A-b_C 9é\x7f漢 Z") == ["a", "b", "c", "9é", "漢", "z"] or decontam.words_of("A-b_C 9é\x7f漢 Z") == [x.encode() for x in ("a", "b", "c", "9é", "漢", "z")]
    assert decontam.words_of(None) == []


@given(st.lists(WORDS, min_size=1, max_size=5))
@settings(max_examples=60, deadline=None)
def test_super_kmers_cover_every_window_once(docs):
    for words in docs:
        runs = substrings.super_kmers(words, 6, 3)
        assert [s for _, a, n in runs for s in range(a, a + n)] == list(range(max(0, len(words) - 5)))


def test_equal_windows_share_their_minimiser():
    rng = random.Random(1)
    passage = [rng.choice("abcdefg") for _ in range(9)]
    keys = set()
    for _ in range(20):
        words = [rng.choice("xyz") for _ in range(rng.randrange(5))] + passage + [rng.choice("xyz") for _ in range(4)]
        at = next(i for i in range(len(words)) if words[i : i + 9] == passage)
        keys.add(next(m for m, a, n in substrings.super_kmers(words, 9, 4) if a <= at < a + n))
    assert len(keys) == 1


def lcs(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(row[j + 1], new[-1]))
        row = new
    return row[-1]


@given(st.lists(st.integers(0, 3), max_size=14), st.lists(st.integers(0, 3), max_size=14), st.integers(0, 14))
@settings(max_examples=400, deadline=None)
def test_banded_alignment_equals_full_table(a, b, least):
    full = lcs(a, b)
    assert neardup.aligned(a, b, least) == (full if full >= least else -1)


def test_sketch_follows_order_and_similarity():
    rng = np.random.default_rng(3)
    words = [f"w{i}" for i in rng.integers(0, 5000, 400)]
    near = words[:200] + ["edited"] + words[201:]
    shuffled = [w for i in range(0, 400, 40) for w in words[360 - i : 400 - i]]
    shared = lambda a, b: len(set(neardup.sketch(" ".join(a))) & set(neardup.sketch(" ".join(b))))
    assert shared(words, words) == neardup.HASHES
    assert shared(words, near) >= 18
    assert shared(words, shuffled) <= 6  # the same k-mers, nearly all, in another order
    assert shared(words, [f"v{i}" for i in range(400)]) == 0
    assert neardup.sketch("") == [] and len(neardup.sketch("one two")) == neardup.HASHES


def test_recall_at_the_bound():
    rng = np.random.default_rng(5)
    missed = 0
    for _ in range(60):
        words = [f"w{i}" for i in rng.integers(0, 9000, 300)]
        other = words[:30] + ["x"] * 1 + words[30:140] + ["y"] + words[141:240] + ["z"] + words[241:]
        missed += not set(neardup.sketch(" ".join(words))) & set(neardup.sketch(" ".join(other)))
    assert missed == 0


def test_pairs_exactly_at_the_bound_are_links():
    for shared in range(4, 400, 4):  # shared of shared * 5 / 4, split between the two sides in three ways
        extra = shared // 4
        for own in {0, extra // 2, extra}:
            a = [*range(shared), *range(10_000, 10_000 + own)]
            b = [*range(shared), *range(20_000, 20_000 + extra - own)]
            assert neardup.similarity(a, b) == pytest.approx(0.8), (shared, own)
            assert neardup.similarity(a, [*b, -1]) == 0.0


def test_short_pairs_at_the_bound_always_share_a_key():
    unmet = 0
    for i in range(2000):
        n = 8 + i % 13
        a = [f"w{i}x{j}" for j in range(n)]
        b = [*a, "y"]
        if neardup.similarity(neardup.kmers(" ".join(a)).tolist(), neardup.kmers(" ".join(b)).tolist()):
            unmet += not set(neardup.keys_of(" ".join(a))) & set(neardup.keys_of(" ".join(b)))
    assert unmet == 0
    edge = [f"e{j}" for j in range(neardup.SHORT + 4)]  # 16 k-mers against 20, on both sides of SHORT
    assert set(neardup.keys_of(" ".join(edge))) & set(neardup.keys_of(" ".join([*edge, *"pqrs"])))


def test_grammar_scopes():
    table, lexicon = toxicity.composed(), toxicity.Lexicon({})
    kinds = lambda t: {k for k, v in zip(toxicity.KINDS, toxicity.channels(t, lexicon, table)[0], strict=True) if v}
    assert kinds("what a moron.") == {"plain"}
    assert kinds("you are a total idiot") == {"aimed"}
    assert kinds("you are not a very stupid man") == {"negated"}
    assert kinds("she said that he is an idiot. fine") == {"reported"}
    assert kinds("i will hurt you") == {"threat"} and kinds("i will not hurt you") == {"negated"}
    assert kinds("he wrote that they will burn you") == {"reported"} and kinds("hurt, you will") == set()
    assert kinds("not here. you idiot") == {"aimed"}
    assert kinds("a calm sentence about nothing") == set() and kinds("") == set()
    assert len(table) < 5000


def test_the_composition_equals_the_cascade_run_word_by_word():
    rng, table = random.Random(5), toxicity.composed()
    for _ in range(300):
        tape = [rng.choice(toxicity.SYMBOLS) for _ in range(rng.randrange(1, 14))]
        want = list(tape)
        for step, state in toxicity.CASCADE:  # each transducer over the whole tape that the one before wrote
            for i, symbol in enumerate(want):
                state, want[i] = step(state, symbol)
        at, got = 0, []
        for symbol in tape:
            at, kind = table[at][toxicity.SYMBOLS.index(symbol)]
            got.append(kind)
        assert got == [toxicity.KINDS.index(x[1:]) if x[0] == "!" else -1 for x in want]


def test_kinds_without_examples_keep_their_weights():
    x = np.array([[1.0, 0.0, 1.0, 0, 0, 0], [1.0, 0, 0, 0, 0, 0]] * 20)
    w = toxicity.logistic(x, np.array([1.0, 0.0] * 20), np.ones(40))
    assert w[2] > toxicity.DEFAULT[2] and w[5] == pytest.approx(toxicity.DEFAULT[5]) and w[4] == pytest.approx(toxicity.DEFAULT[4])


def test_only_near_copies_count_once():
    rng = random.Random(3)
    least = sorted((f"w{i}" for i in range(9000)), key=lambda w: zlib.crc32(w.encode()))[:3]  # equal smallest words in unlike texts
    texts = [" ".join([*least, *(f"t{i}x{rng.randrange(999)}" for _ in range(80))]) for i in range(20)]
    near = texts[0].split()
    near[50] = "edited"
    rows = [(i, 1, neardup.sketch(t)) for i, t in enumerate([*texts, " ".join(near), texts[1], "", " "])]
    assert toxicity.unlike(rows) == [*range(20), 22]
    assert toxicity.unlike([(i, i % 2, k) for i, _, k in rows[:1] * 2] + [(7, 0, rows[0][2])]) == [0]


def test_language_model_learns_and_calibrates():
    rng = random.Random(2)
    make = lambda parts: " ".join("".join(rng.choice(parts) for _ in range(3)) for _ in range(40))
    rows = [(make(["the", "ing", "er"]), 0) for _ in range(60)] + [(make(["eau", "tion", "que"]), 1) for _ in range(60)]
    samples = []
    for text, y in rows:
        c = langid.counts_of(text)
        nz = np.flatnonzero(c)
        samples.append((nz, c[nz], y))
    idf = np.ones(langid.COLUMNS)
    w, t = langid.fit(samples, idf, 2)
    right = sum(int((langid.with_bias(c, langid.weighted(c, n, idf))[1] @ w[langid.with_bias(c, n)[0]]).argmax()) == y for c, n, y in samples)
    assert right == len(samples) and 0.05 <= t <= 5
    assert (w == 0).mean() > 0.5  # the penalty keeps it sparse
    assert not langid.has_letter("123 !?") and langid.counts_of("").sum() == 0


PAGE = """<html><head><title>T</title><style>p{}</style></head><body><nav><ul><li><a href=x>Menu</a></ul></nav><header><h1>Site</h1></header>
<div class="cookie-notice">We use cookies</div><div class="wrap"><aside>side</aside><article class="post"><h1>Head &amp; <i>line</i></h1><p>One<br>two<p>Three&nbsp;&lt;b&gt;
 four<script>var t="</p>";</script></p><ul><li>a<li>b</ul><div class="ad">Buy</div><form><p>Sign up</form><section class="comments"><p>first!</section></article></div><footer>&copy; x</footer></body></html>"""


def test_language_counts_and_steps_equal_plain_loops(monkeypatch):
    text = "Été, naïve  ÑANDÚ 12 x!"
    x = langid.letters(text).tolist()
    want = [0] * langid.COLUMNS
    for n in (1, 2, 3):
        for i in range(len(x) - n + 1):
            h = 0
            for j in range(n):
                h = (h * 31 + x[i + j]) * langid.MULTIPLIERS[j] % (1 << 32)
            want[h >> (32 - langid.BITS)] += 1
    assert langid.counts_of(text).tolist() == want
    # Steps of follow-the-regularised-leader, coordinate by coordinate.
    monkeypatch.setattr(langid, "COLUMNS", 5)
    rng, k = random.Random(2), 3
    model = langid.Ftrl(k, l1=0.6)
    z, n = [[0.0] * k for _ in range(6)], [[0.0] * k for _ in range(6)]

    def weight(i, c):
        if abs(z[i][c]) <= 0.6:
            return 0.0
        return -(z[i][c] - math.copysign(0.6, z[i][c])) / ((1.0 + math.sqrt(n[i][c])) / 1.0 + 1e-4)

    for _ in range(60):
        cols = sorted(rng.sample(range(6), 3))
        v, y = [rng.random() for _ in cols], rng.randrange(k)
        model.step(np.array(cols), np.array(v), y)
        w = [[weight(i, c) for c in range(k)] for i in cols]
        e = [math.exp(sum(a * r[c] for a, r in zip(v, w, strict=True))) for c in range(k)]
        for i, a, r in zip(cols, v, w, strict=True):
            for c in range(k):
                g = a * (e[c] / sum(e) - (c == y))
                z[i][c] += g - (math.sqrt(n[i][c] + g * g) - math.sqrt(n[i][c])) * r[c]
                n[i][c] += g * g
    got = model.rows(slice(None))
    assert all(got[i, c] == pytest.approx(weight(i, c), abs=1e-9) for i in range(6) for c in range(k)) and (got == 0).any()


def test_html_blocks():
    assert html.main_text(PAGE) == "Head & line\n\nOne two\n\nThree <b> four\n\na\n\nb"


def test_html_edges():
    for x in (None, "", "   ", "<p", "<!-- only -->", "<script>x", "</div></p>"):
        assert html.main_text(x) in ("", "<p")
    assert html.main_text("plain text &amp; more") == "plain text & more"
    assert html.main_text("<div>" * 3000 + "deep" + "</div>" * 3000) == "deep"
    assert html.main_text("<p>" + "long " * 100_000).startswith("long long")


def test_winning_path_beats_a_page_of_its_own():
    page = "<body><div class='promo-box9'><p>" + "noise " * 50 + "</p></div><div class='main-text'><p>short</p></div></body>"
    path = next(k.path for s, k in html.containers(html.parse(page)) if "main" in k.words)
    assert html.main_text(page, [path]) == "short"


def test_an_article_split_over_containers_is_whole():
    long, other = "first part " * 30, "second part " * 20
    want = "\n\n".join(["T", long.strip(), other.strip()])
    parts = f"<h1>T</h1><div><p>{long}</p></div><div><p>{other}</p></div>"
    assert html.main_text(f"<body><article>{parts}</article></body>") == want
    assert html.main_text(f"<body><main><div>{parts}</div></main></body>") == want
    assert html.main_text(f"<body><div class=nav>Menu</div><div><div>{parts}</div></div></body>") == want
    assert html.main_text(f"<body><article><div class=content>{parts}<h4>S</h4><dl><dd>d</dl></div></article></body>") == want + "\n\nS\n\nd"


def test_an_unclosed_element_does_not_cut_the_page():
    for tag in ("button", "svg", "object", "canvas", "video", "select", "math", "audio", "template"):
        page = f"<body><article><p>before</p><{tag} class=x><p>after</p></article></body>"
        assert html.main_text(page) == "before\n\nafter", tag
        assert html.main_text(page.replace("</article>", f"<{tag}>no</{tag}><p>end</p></article>")) == "before\n\nafter\n\nend", tag
    assert html.main_text("<p>a<button>no</button>b<script>'</svg>'</script><svg>c") == "abc"


@pytest.mark.parametrize("piece", ["<a ", '<a href="x', "<div class=k>", "<p>x", "<ul><li>", "<b></i>", "<svg ", "<svg>", "<script x ", "<!", "< ", "<section>y", "<table><td>", '<a ">" ', "<head>", "<option>", "<a '><b \">"])
def test_time_grows_with_the_page_only(piece):
    def took(n):
        begin = time.perf_counter()
        html.main_text(piece * n)
        return time.perf_counter() - begin

    took(100)
    assert took(20_000) < 4  # the slowest takes under a second; it took minutes where time grows with the square


def test_very_broken_and_deep_pages():
    begin = time.perf_counter()
    assert html.main_text("<a " * 400_000 + "x").endswith("x")
    assert html.main_text("<div>" * 100_000 + "deep") == "deep"
    assert html.main_text("<b>" * 50_000 + "in" + "</i>" * 50_000) == "in"
    assert time.perf_counter() - begin < 20


def test_a_quote_that_is_not_closed_hides_nothing():
    assert html.main_text('<article><p>one</p><p title="x>two</p><p>three</p></article>') == "one\n\ntwo\n\nthree"
    assert html.main_text("<article><p title='a>b'>one</p>1 < 2</article>") == "one\n\n1 < 2"
    assert html.main_text("<p>a 1<2 <!-- no") == "a 1<2"


def test_pages_of_known_articles():
    rng = random.Random(5)
    words = lambda n: " ".join(rng.choice(["alpha", "beta", "Gamma,", "&amp;", "delta.", "&eacute;t&eacute;", "1&lt;2"]) for _ in range(n))
    tagged = {"p": "<p>{}</p>", "open p": "<p class=t1>{}", "h2": "<h2>{}</h2>", "quote": "<blockquote>{}</blockquote>", "li": "<ul><li>{}</ul>", "div": "<div><p>{}</p></div>", "bold": "<p><b>{}</b></p>", "span": "<div><span>{}</span></div>"}
    sides = ["<nav><ul><li><a href=/a>{}</a></ul></nav>", "<div class='ad'>{}</div>", "<aside><p>{}</p></aside>", "<div id=comments><p>{}</p></div>", "<form><p>{}</p></form>", "<script>var t='</p>{}';</script>", "<div class='cookie-notice'>{}</div>", "<!-- {} -->", "<header><p>{}</p></header>", "<style>{}</style>"]
    frames = ["<article>{}</article>", "<main>{}</main>", "<div class='post-content'>{}</div>", "<div class=wrap><article>{}</article></div>", "<main><div>{}</div></main>", "<div id=content><section>{}</section></div>"]
    for _ in range(200):
        texts, body = [], []
        for _ in range(rng.randint(2, 9)):
            t = words(rng.randint(3, 60))
            texts.append(unescape(t))
            body.append(tagged[rng.choice(sorted(tagged))].format(t.replace(" ", rng.choice([" ", "\n  ", " \t"]))))
            if rng.random() < 0.2:
                body.append(rng.choice(sides[1:4] + sides[5:6]).format(words(20)))
        beside = [rng.choice(sides).format(words(rng.randint(2, 30))) for _ in range(rng.randint(0, 6))]
        cut = rng.randint(0, len(beside))
        page = f"<!DOCTYPE html><html><head><title>T</title></head><body>{''.join(beside[:cut])}{rng.choice(frames).format(''.join(body))}{''.join(beside[cut:])}<footer>&copy;</footer></body></html>"
        assert html.main_text(page) == "\n\n".join(texts), page


def test_crc_and_digest_of_an_empty_payload():
    p = media.as_payload(None)
    assert len(p) == 576 and zlib.crc32(p[-32:]) == zlib.crc32(b"\xff" * 32) and hashlib.sha256(p).hexdigest()
