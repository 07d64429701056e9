"""The pipeline operators on small tables: edge cases, brute force, and what each promises."""

import hashlib
import itertools
import math
import random
import tarfile
import zlib

import pytest
from pyspark.sql import functions as F

from closegroups.llm import decontam, html, langid, media, neardup, packing, quality, substrings, toxicity, urlfilter
from closegroups.llm.common import scratch

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, digest string, row long, host string, keys int"


def documents(spark, rows):
    """Rows (doc_id, text), with extra columns whose names the operators use inside."""
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), "d", 1, "h", 2) for i, t in rows], SCHEMA)


def prose(rng, n):
    return " ".join("".join(rng.choice(["ba", "ko", "ti", "ru", "me", "so"]) for _ in range(rng.randrange(1, 5))) for _ in range(n))


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(11)
    base = [prose(rng, 90) for _ in range(12)]
    passage = prose(rng, 70)
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(20 + i, base[0]) for i in range(6)]  # exact copies
    for i in range(5):  # near copies
        w = base[1].split()
        w[10 + 15 * i] = "edited"
        rows.append((40 + i, " ".join(w)))
    rows += [(60 + i, f"{prose(rng, 40)} {passage} {prose(rng, 30)}") for i in range(8)]
    rows += [(90, None), (91, ""), (92, " \n\t "), (93, "one two"), (94, "one two"), (95, "x " * 30_000), (None, base[2]), (None, None), (5, base[5]), (5, "other text of the same id")]
    return rows


@pytest.fixture(scope="module")
def docs(spark, texts):
    return documents(spark, texts)


@pytest.fixture(scope="module")
def none(spark):
    return documents(spark, [])


def test_media(spark, docs, none, texts):
    folder = scratch(spark, "t")
    located = media.store_payloads(docs, folder)
    got = media.media_features(docs).collect()
    assert sorted(str(r.doc_id) for r in got) == sorted(str(i) for i, _ in texts)
    want = sorted((str(i), hashlib.sha256(media.as_payload(t)).hexdigest(), zlib.crc32(media.as_payload(t)[-32:]), len((t or "").encode())) for i, t in texts)
    assert sorted((str(r.doc_id), r.payload_sha256, r.tail_crc32, r.n_bytes) for r in got) == want
    assert len({(r.payload_sha256, r.feature, r.media_sha256) for r in got}) == len({r.payload_sha256 for r in got})
    for r in got[:20]:
        with open(r.shard.removeprefix("file://"), "rb") as f:
            f.seek(r.offset)
            assert hashlib.sha256(f.read(r.media_bytes)).hexdigest() == r.media_sha256 and r.digest == r.payload_sha256
    heads = media.read_headers(located).collect()
    assert all(r.width == 576 and r.bit_depth == 8 and r.height >= 1 for r in heads)
    shards = {r.shard for r in heads}
    names = [m.name for s in shards for m in tarfile.open(s.removeprefix("file://"))]
    assert {n.removesuffix(".png") for n in names} == {r.digest for r in heads}
    assert media.media_features(none).count() == 0


def test_packing(docs, none, texts):
    pieces = packing.packed_pieces(docs, 64).collect()
    by = {}
    for p in pieces:
        by.setdefault(p.sequence_id, []).append(p)
    for s, own in by.items():
        at = 0
        for p in sorted(own, key=lambda p: p.offset):
            assert p.offset == at and p.length > 0 and zlib.crc32(bytes(p.ids)) == p.ids_crc32
            at += p.length
        assert at == 64 or s == max(by)
    assert sorted(by) == list(range(len(by)))
    encoder = packing.Encoder()
    assert sum(p.length for p in pieces) == sum(len(encoder.ids(t or "")) for _, t in texts)
    long = sorted((p for p in pieces if p.doc_id == 95), key=lambda p: p.start)
    assert b"".join(bytes(p.ids) for p in long) == encoder.ids(dict(texts)[95]).tobytes()
    assert packing.packed_pieces(none).count() == 0


def brute_removed(texts, window):
    owner, rows = {}, []
    for i, t in sorted(texts, key=lambda r: (r[0] is None, r[0] or 0)):
        w = substrings.words_of(t)
        for s in range(len(w) - window + 1):
            owner.setdefault(tuple(w[s : s + window]), i if i is not None else substrings.LAST)
    for i, t in texts:
        w = substrings.words_of(t)
        gone = set()
        for s in range(len(w) - window + 1):
            if owner[tuple(w[s : s + window])] < (i if i is not None else substrings.LAST):
                gone.update(range(s, s + window))
        rows.append((str(i), len(w), len(gone), hashlib.sha256(" ".join(x for j, x in enumerate(w) if j not in gone).encode()).hexdigest()))
    return sorted(rows)


@pytest.mark.parametrize("crowd", [256, 2])
def test_substrings(docs, none, texts, crowd):
    got = substrings.deduplicated(docs, 20, 5, crowd)
    assert sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in got.collect()) == brute_removed(texts, 20)
    if crowd == 2:
        assert substrings.deduplicated(none).count() == 0
        kept = substrings.cleaned(docs, 20, 5)
        assert kept.columns == docs.columns and kept.count() == len(texts)


def test_near_duplicates(docs, none, texts):
    got = neardup.near_duplicates(docs).collect()
    assert len(got) == len(texts)
    cls = {}
    for r in got:
        cls.setdefault(r.class_id, set()).add(r.doc_id)
    assert cls[0] == {0, *range(20, 26)} and cls[1] == {1, *range(40, 45)} and cls[93] == {93, 94} and cls[90] == {90, 91, None}
    assert cls[92] == {92} and cls[2] == {2, None} and cls[60] == {60}
    kept = neardup.deduplicated(docs)
    assert kept.columns == docs.columns
    ids = [r.doc_id for r in kept.collect()]
    assert len(ids) == len({r.class_id for r in got} | {"5b"}) and ids.count(5) == 2 and not {20, 41, 94, 91} & set(ids)
    assert neardup.near_duplicates(none).count() == 0 and neardup.deduplicated(none).count() == 0


def brute_classes(rows):
    """doc_id -> smallest doc_id connected to it, by comparing all pairs of texts."""
    seqs = [(i, neardup.kmers(t or "").tolist()) for i, t in rows]
    up = {i: i for i, _ in rows}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for p, (i, a) in enumerate(seqs):
        for j, b in seqs[:p]:
            x, y = top(i), top(j)
            if x != y and neardup.similarity(a, b):
                up[max(x, y)] = min(x, y)
    return {i: top(i) for i, _ in rows}


@pytest.mark.parametrize("block", [4096, 4])
def test_near_duplicates_equal_brute_force(spark, monkeypatch, block):
    """Near copies with pairs on both sides of the bound, some of which share edits, in one group and in chains."""
    monkeypatch.setattr(neardup, "BLOCK", block)
    rng = random.Random(21)
    rows = []
    for group in range(4):
        base = prose(rng, 100).split()
        for i in range(25 if group else 60):
            w = list(base)
            for at in rng.sample(range(8, 92, 6), rng.choice((1, 1, 2, 2, 3))):
                w[at] = rng.choice(("edit", "change", f"own{i}"))
            rows.append((100 * group + i, " ".join(w)))
    rng.shuffle(rows)
    found = {r.doc_id: r.class_id for r in neardup.near_duplicates(documents(spark, rows)).collect()}
    want = brute_classes(rows)
    assert found == want and len(set(want.values())) > 8


def test_near_duplicates_of_the_given_documents_equal_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    found = {r.doc_id: r.class_id for r in neardup.near_duplicates(docs).collect()}
    assert found == brute_classes(rows)


def test_a_bucket_of_unlike_texts_loses_no_link(spark):
    """Texts that share one long passage meet in many buckets; the two true pairs among them are found."""
    rng = random.Random(4)
    passage = prose(rng, 60)
    rows = [(i, f"{prose(rng, 25)} {passage}") for i in range(30)]
    rows += [(100, rows[17][1] + " tail"), (101, rows[23][1] + " end")]
    found = {r.doc_id: r.class_id for r in neardup.near_duplicates(documents(spark, rows)).collect()}
    assert found[100] == 17 and found[101] == 23 and sum(k == v for k, v in found.items()) == 30


def test_short_pairs_that_the_sketch_misses_are_found(spark):
    pairs = [(f"s{i} " + " ".join(f"w{i}x{j}" for j in range(7)), i) for i in range(3000)]
    missed = [(i, t) for t, i in pairs if not set(neardup.sketch(t)) & set(neardup.sketch(t + " tail"))]
    rows = [*missed, *((10_000 + i, t + " tail") for i, t in missed)]
    assert missed
    found = {r.doc_id: r.class_id for r in neardup.near_duplicates(documents(spark, rows)).collect()}
    assert all(found[10_000 + i] == i for i, _ in missed)


def test_decontamination(spark, docs, none, texts):
    long = texts[3][1].split()
    items = spark.createDataFrame([(1, " ".join(long[5:30]).upper()), (2, "one two"), (3, None), (4, "..."), (5, "never seen words here at all in any of these texts ok"), (2, "one two")], "item_id long, text string")
    got = {str(r.doc_id): r for r in decontam.contaminated(docs, items).collect()}
    assert got["3"].n_hit == 25 and got["3"].n_items == 1 and got["3"].contaminated
    assert got["93"].n_hit == 2 and got["93"].items_sha256 == hashlib.sha256(b"2").hexdigest()
    assert not got["4"].contaminated and got["90"].n_words == 0
    kept = {r.doc_id for r in decontam.kept(docs, items).collect()}
    assert not {3, 93, 94} & kept and {4, 90, 91} <= kept
    assert decontam.contaminated(none, items).count() == 0 and decontam.contaminated(docs, items.limit(0)).where("contaminated").count() == 0
    with pytest.raises(ValueError):
        decontam.items_of(items, limit=10)


def test_toxicity(spark):
    rng = random.Random(6)
    rows, marks = [], []
    for i in range(400):
        toxic = i % 5 == 0
        t = prose(rng, 40)
        if toxic:
            t += " " + rng.choice(["you idiot", "grumba" + prose(rng, 1), "such a grumbaxx"]) + ". " + prose(rng, 10)
        rows.append((i, t))
        marks.append((i, 1, int(toxic)))
    edge = [(1000, None), (1001, ""), (None, "calm"), (1002, "grumbaqq " * 5000)]
    docs, labels = documents(spark, rows + edge), spark.createDataFrame([*marks, (3, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in toxicity.judged(docs, labels).collect()}
    right = sum(got[i].predicted == t for i, _, t in marks if got[i].held_out)
    assert right >= 0.97 * sum(got[i].held_out for i, _, _ in marks)
    assert got[1000].predicted == got[1001].predicted == 0 and got[1002].predicted == 1 and all(0 <= r.score <= 1 for r in got.values())
    bare = toxicity.judged(docs.limit(5), labels.limit(0)).collect()
    assert len(bare) == 5
    assert toxicity.score(docs.limit(0), {"forms": {}, "weights": toxicity.DEFAULT}).count() == 0
    model = {"forms": {"grumba*": 5.0}, "weights": toxicity.DEFAULT}
    assert 1002 not in {r.doc_id for r in toxicity.kept(docs, model).collect()}


def test_the_base_rate_does_not_depend_on_the_sample(spark):
    rng = random.Random(9)
    rows = [(i, int(i % 10 == 0)) for i in range(2500)]
    docs = documents(spark, [(i, prose(rng, 30) + (" you idiot" if rng.random() < (0.7 if t else 0.06) else "")) for i, t in rows])
    labels = spark.createDataFrame([(i, 1, t) for i, t in rows], "doc_id long, quality int, toxic int")
    whole, few = toxicity.train(docs, labels), toxicity.train(docs, labels, 190)
    assert abs(whole["weights"][0] - few["weights"][0]) < 1.0
    sizes = {r.toxic: (r.n, r.w) for r in toxicity.sampled_marks(labels, 190).groupBy("toxic").agg(F.count("*").alias("n"), F.sum("weight").alias("w")).collect()}
    assert sizes[0][0] < 300 and sizes[0][1] / sizes[1][1] == pytest.approx(9, rel=0.15)


def test_quality(spark):
    rng = random.Random(7)
    rows = [(i, prose(rng, 50) if i % 4 else "### | ### " * 40, "en", f"s{i % 3}") for i in range(300)] + [(900, None, None, None), (901, "", "en", "new")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    labels = spark.createDataFrame([(i, int(i % 4 > 0), 0) for i in range(0, 300, 2)] + [(1, None, None)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in quality.judged(docs, labels).collect()}
    assert len(got) == 302 and all(got[i].predicted == int(i % 4 > 0) for i in range(300)) and 0 < got[900].score < 1
    assert {r.score for r in quality.judged(docs, labels.limit(0)).collect()} == {0.5}
    assert quality.judged(docs.limit(0), labels).count() == 0


def test_quality_equals_plain_arithmetic(spark):
    rng = random.Random(17)
    rows = [(i, prose(rng, rng.randrange(5, 60)) + " # |" * rng.randrange(6), rng.choice(["en", "fr", None]), f"s{rng.randrange(5)}") for i in range(260)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    labels = spark.createDataFrame([(i, int(rng.random() < (0.8 if rows[i][3] < "s2" else 0.3)), 0) for i in range(0, 260, 2)], "doc_id long, quality int, toxic int")
    measured = quality.measured(docs)
    model, own = quality.train(measured, labels), {r.doc_id: r for r in measured.collect()}
    good = {r.doc_id: r.quality for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 5}
    share = (sum(good.values()) + 1) / (len(good) + 2)
    bin_of = lambda c, x: sum(x > b for b in model["borders"][c])
    cells, hosts, paths = {}, {}, {}
    for i, y in good.items():
        r = own[i]
        for c in model["borders"]:
            cells.setdefault((c, bin_of(c, r[c])), []).append(y)
        hosts.setdefault(r.host, []).append(y)
        paths.setdefault((r.host, r.path), []).append(y)
    logit = lambda p: math.log(p / (1 - p))
    odds = {k: logit((sum(v) + 2 * share) / (len(v) + 2)) - logit(share) for k, v in cells.items()}

    def strength(groups):
        n = sum(map(len, groups))
        chi = sum((sum(v) - len(v) * share) ** 2 / len(v) for v in groups)
        rho = min(0.9, max(0.0, (chi / (share * (1 - share)) - len(groups)) / max(1.0, n - sum(len(v) ** 2 for v in groups) / n)))
        return min(1e4, (1 - rho) / rho) if rho else 1e4

    a, b = strength(list(hosts.values())), strength(list(paths.values()))
    for r in quality.score(measured, model).collect():
        o = own[r.doc_id]
        host = (sum(hosts[o.host]) + a * share) / (len(hosts[o.host]) + a) if o.host in hosts else share
        path = (sum(paths[o.host, o.path]) + b * host) / (len(paths[o.host, o.path]) + b) if (o.host, o.path) in paths else host
        evidence = sum(odds.get((c, bin_of(c, o[c])), 0.0) for c in model["borders"]) / len(model["borders"]) ** 0.5
        assert r.score == pytest.approx(1 / (1 + math.exp(-evidence - logit(path))), abs=1e-9)


def test_language_id(spark):
    rng = random.Random(8)
    make = lambda parts: " ".join("".join(rng.choice(parts) for _ in range(3)) for _ in range(30))
    rows = [(i, make(["the", "ing"]) if i % 2 else make(["ção", "nho"]), "en" if i % 2 else "pt") for i in range(200)]
    edge = [(900, None, "en"), (901, "123 ...", "en"), (902, "", None), (903, make(["the", "ing"]) * 200, None), (None, "thething", None)]
    docs = spark.createDataFrame(rows + edge, "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in langid.identified(docs).collect()}
    assert all(got[i].lang_pred == lang for i, _, lang in rows) and got[903].lang_pred == "en"
    assert got[900].lang_pred == got[901].lang_pred == got[902].lang_pred == "und" and all(0 <= r.score <= 1 for r in got.values())
    assert {r.lang_pred for r in langid.identified(docs.where("lang IS NULL")).collect()} == {"und"}
    assert langid.identified(docs.limit(0)).count() == 0


def test_html(spark):
    odd = "<body><div class='story{}'><p>{}</p></div><div class='promo-list'><p>{}</p></div></body>"
    rows = [(i, "https://a.net/x", odd.format(i, "main words " * 9, "buy")) for i in range(6)] + [(10, "https://a.net/y", None), (11, None, "<p>alone"), (11, None, "<p>alone"), (12, "https://b.net/", "")]
    pages = spark.createDataFrame([(*r, "h", ["w"]) for r in rows], "page_id long, url string, html string, host string, winning array<string>")
    got = sorted((r.page_id, r.text, r.n_chars) for r in html.extracted(pages).collect())
    text = ("main words " * 9).strip()
    assert got == [*((i, text, len(text)) for i in range(6)), (10, "", 0), (11, "alone", 5), (11, "alone", 5), (12, "", 0)]
    assert html.extracted(pages.limit(0)).count() == 0


def test_url_rules(spark):
    urls = ["http://x.NET/a", "https://a.b.example.net/en/1", "http://example.com/de/", "http://example.org/fr/z", "http://org/fr/", "http://net?x=/", "nothing", None, "http://netx/", "http://example.com/de", "ftp://Q.example.net/en", "a://b://c/d"]
    pages = spark.createDataFrame([(i, u, "r") for i, u in enumerate(urls)] + [(3, urls[3], "r")], "page_id long, url string, rule string")
    mined = spark.createDataFrame([(["l:netx"], 0.9, 2.0, 0.1)], "tokens array<string>, confidence double, lift double, support double")
    got = urlfilter.judge(pages, mined).collect()
    assert len(got) == 13
    by = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in got}
    assert by[0] == ("x.net", "/a", "net/", "block") and by[1] == ("a.b.example.net", "/en/1", "example.net/en/", "allow")
    assert by[2] == ("example.com", "/de/", "example.com/de/", "block") and by[3][2:] == ("org/fr/", "allow") == by[4][2:]
    assert by[5] == ("net", "", None, "allow") and by[6] == ("", "", None, "allow") == by[7] and by[8] == ("netx", "/", None, "block")
    assert by[9][2] is None and by[10][:3] == ("q.example.net", "/en", "net/") and by[11][0] == "b:"


def test_mined_rules(spark):
    rows = [(f"http://cheap-pills.site{i % 7}.com/p/{i}", True) for i in range(40)] + [(f"http://news.site{i % 7}.com/p/{i}", i % 20 == 0) for i in range(160)]
    mined = urlfilter.mine_rules(spark.createDataFrame(rows, "url string, bad boolean"))
    tokens = {t for r in mined.collect() for t in r.tokens}
    assert "t:pills" in tokens and "l:news" not in tokens
    assert not any({"t:pills", "t:cheap"} <= set(r.tokens) for r in mined.collect())  # says no more than one of the two
    empty = spark.createDataFrame([], "url string, bad boolean")
    assert urlfilter.mine_rules(empty).count() == 0


def test_mined_rules_equal_brute_force(spark):
    rng = random.Random(29)
    rows = []
    for i in range(240):
        a, b, c = rng.choice(["win", "news", "shop"]), rng.choice(["casino", "blog", "pills"]), rng.choice(["com", "org"])
        rows.append((f"http://{a}-{b}.{c}/{rng.choice('pqr')}/{i}?{rng.choice(['ref', 'id'])}=1", rng.random() < (0.95 if (a, b) == ("win", "casino") or b == "pills" and c == "org" else 0.1)))
    labelled = spark.createDataFrame(rows, "url string, bad boolean")
    tokens = labelled.select("bad", urlfilter.url_tokens(F.col("url")).alias("t")).collect()
    n, base = len(tokens), sum(r.bad for r in tokens) / len(tokens)
    held = {}
    for r in tokens:
        items = sorted([*r.t, *([urlfilter.BAD] if r.bad else [])])
        for size in range(1, len(items) + 1):
            for combo in itertools.combinations(items, size):
                held[combo] = held.get(combo, 0) + 1
    least = max(1, math.ceil(math.log(sum(len(k) == 1 for k in held) / 0.01) / -math.log(base) - 1e-9))
    frequent = {k: v for k, v in held.items() if v >= least}
    rules = {}
    for k, seen in frequent.items():
        bad = frequent.get(tuple(sorted([*k, urlfilter.BAD])), 0) if urlfilter.BAD not in k else 0
        if bad and bad / seen >= 0.5 and bad / seen / base >= 1.5:
            gain = bad * math.log(bad / (seen * base)) + ((seen - bad) * math.log((seen - bad) / (seen * (1 - base))) if seen > bad else 0.0)
            if gain >= math.log(max(len(frequent), sum(len(x) == 1 for x in held)) / 0.01):
                rules[k] = bad / seen
    want = {k: v for k, v in rules.items() if not any(rules.get(tuple(x for x in k if x != t), -1) >= v - 1e-12 for t in k)}
    got = {tuple(r.tokens): r.confidence for r in urlfilter.mine_rules(labelled).collect()}
    assert want and set(got) == set(want) and all(got[k] == pytest.approx(want[k]) for k in want)


def test_a_small_spam_family_is_mined(spark):
    rows = [(f"http://win-casino.site{i % 5}.com/p/{i}", True) for i in range(20)] + [(f"http://news.site{i % 7}.com/p/{i}", i % 5 == 0) for i in range(1980)]
    mined = urlfilter.mine_rules(spark.createDataFrame(rows, "url string, bad boolean")).collect()
    assert any(r.tokens == ["t:casino"] for r in mined) and all({"t:casino", "t:win", "l:win-casino"} & set(r.tokens) or any("win-casino" in t for t in r.tokens) for r in mined)


def test_decontamination_in_blocks_equals_one_block(spark, docs, texts, monkeypatch):
    long = texts[3][1].split()
    items = spark.createDataFrame([(1, " ".join(long[5:30])), (2, " ".join(long[12:40])), (3, texts[4][1]), (4, "one two"), (5, None), (6, texts[3][1])], "item_id long, text string")
    run = lambda: sorted((str(r.doc_id), r.n_words, r.n_hit, r["items"]) for r in decontam.contaminated(docs, items).collect())
    left = lambda: sorted(str(r.doc_id) for r in decontam.kept(docs, items).collect())
    whole, clean = run(), left()
    monkeypatch.setattr(decontam, "BLOCK_BYTES", 100)
    assert len(list(decontam.blocks(decontam.streamed(items), 10))) > 5
    assert run() == whole and left() == clean
    monkeypatch.setattr(decontam, "BLOCK_BYTES", 8 << 20)
    monkeypatch.setattr(decontam, "MODEL_BYTES", 20_000)
    assert run() == whole and left() == clean


def test_media_metadata_comes_from_header_reads(docs, monkeypatch):
    own = media.read_headers
    monkeypatch.setattr(media, "read_headers", lambda x: own(x).withColumn("height", F.col("height") + 1000))
    assert all(r.height > 1000 for r in media.media_features(docs).select("height").collect())
