"""Every operator of the subpackage against brute force, with nulls, empty and long texts, ties, repeats, empty tables
and extra columns whose names clash."""

import base64
import hashlib
import random
import re
import struct
import zlib
from array import array
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

from picrank.llm import components, language, licenses, media, packing, quality, queries, simhash, suffixes, topk, warc, word_bpe

RNG = random.Random(11)
WORDS = ["the", "Quick", "brown", "naïve", "Über", "don't", "x2", "C'EST", "日本語", "Привет", "<|endoftext|>", "a_b", "100%", "…", "İstanbul", "é"]
LONG = " ".join(RNG.choice(WORDS[:8]) for _ in range(4000))
TEXTS = ["", None, " \n\t ", "one", "one two", "The same text here twice.", "The same text here twice.", LONG, LONG + " tail", "words\x1cwith\x85odd\xa0spaces", *(" ".join(RNG.choice(WORDS) for _ in range(RNG.randrange(1, 60))) for _ in range(30))]


@pytest.fixture(scope="module")
def docs(spark):
    """Extra columns carry names that the operators use inside."""
    rows = [(i, t, "en" if i % 2 else None, "s", len(t or ""), i, "x", 1.5) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, block int, ids string, score double")


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("false")


def test_packing(docs, none):
    from tokenizers import Tokenizer

    vocab = queries.vocabulary("byte_bpe_50k.json")
    got = packing.pack_documents(docs, vocab).toPandas()
    tok, own = Tokenizer.from_file(vocab), defaultdict(list)
    for r in got.itertuples():
        own[r.doc_id].append(r)
    for doc, text in enumerate(TEXTS):
        ids = [*tok.encode(text or "", add_special_tokens=False).ids, 0]
        pieces = sorted(own[doc], key=lambda r: r.piece)
        assert [p.start for p in pieces] == list(np.cumsum([0, *[p.length for p in pieces]])[:-1])
        assert all(p.length == 2048 for p in pieces[1:])
        assert all(zlib.crc32(array("I", ids[p.start : p.start + p.length]).tobytes()) == p.ids_crc32 for p in pieces)
        assert sum(p.length for p in pieces) == len(ids)
    for _, seq in got.sort_values("offset").groupby("sequence_id"):
        assert list(seq["offset"]) == list(np.cumsum([0, *seq["length"]])[:-1]) and seq["length"].sum() <= 2048
    assert packing.pack_documents(none, vocab).count() == 0
    twice = docs.unionByName(docs.withColumn("doc_id", F.lit(None).cast("long"))).unionByName(docs)
    assert packing.pack_documents(twice, vocab).count() == 3 * len(got)


def test_sequences_hold_the_tokens(docs):
    vocab = queries.vocabulary("byte_bpe_50k.json")
    pieces = packing.token_pieces(docs, vocab)
    made = packing.sequences(pieces, packing.pack(pieces)).toPandas()
    assert all(len(r.ids) == 4 * r.length for r in made.itertuples())
    assert sum(made["length"]) == sum(r["length"] for r in pieces.select("length").collect())


def test_bounds_are_bounds_and_repacking_reaches_them(spark):
    for trial in range(30):
        sizes = np.array([RNG.randrange(1, 40) for _ in range(RNG.randrange(1, 9))])
        bins = len(packing.best_fit_decreasing(sizes, 40)[2])
        assert packing.lower_bound(np.bincount(sizes, minlength=41), 40) <= fewest(tuple(sorted(sizes, reverse=True)), 40) <= bins, trial
    rows = spark.createDataFrame([(i, 0, RNG.randrange(1, 2048)) for i in range(3000)], "doc_id long, piece int, length long")
    cert = packing.certificate(rows, packing.pack(rows, group_rows=300))
    assert cert["lower_bound"] <= cert["sequences"] <= 1.03 * cert["lower_bound"]  # groups of 300 are far under the usual size


def fewest(sizes, capacity):
    best = [len(sizes)]

    def grow(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(sizes):
            best[0] = len(bins)
            return
        for k in range(len(bins)):
            if bins[k] + sizes[i] <= capacity and bins[k] not in bins[:k]:
                grow(i + 1, [*bins[:k], bins[k] + sizes[i], *bins[k + 1 :]])
        grow(i + 1, [*bins, sizes[i]])

    grow(0, [])
    return best[0]


def test_word_bpe(docs, none):
    from tokenizers import Tokenizer

    vocab = queries.vocabulary("word_bpe_49k.json")
    got = {r["doc_id"]: r for r in word_bpe.round_trip_digests(docs, vocab).collect()}
    tok = Tokenizer.from_file(vocab)
    assert len(got) == len(TEXTS)
    for doc, text in enumerate(TEXTS):
        ids = tok.encode(text or "", add_special_tokens=False).ids
        assert got[doc]["n_tokens"] == len(ids), text
        assert got[doc]["ids_sha256"] == hashlib.sha256(array("I", ids).tobytes()).hexdigest()
        assert got[doc]["decoded_sha256"] == hashlib.sha256(tok.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert word_bpe.round_trip_digests(none, vocab).count() == 0
    dealt = word_bpe.round_trip_digests(docs.repartition(7).orderBy(F.rand()), vocab)  # not a scan of files
    assert {r["doc_id"]: r["ids_sha256"] for r in dealt.collect()} == {i: r["ids_sha256"] for i, r in got.items()}


def test_decode_keeps_columns(spark):
    from tokenizers import Tokenizer

    vocab = queries.vocabulary("word_bpe_49k.json")
    tok = Tokenizer.from_file(vocab)
    ids = tok.encode("Some words, and <|endoftext|> naïve ones; some words again", add_special_tokens=False).ids
    df = spark.createDataFrame([(1, ids, "x"), (2, [], "x"), (3, None, "x"), (1, ids, "x"), (4, ids[::-1], "x")], "k int, ids array<int>, decoded string")
    got = [r["decoded"] for r in word_bpe.decode(df, vocab).orderBy("k").collect()]
    text = tok.decode(ids, skip_special_tokens=False)
    assert got == [text, text, "", None, tok.decode(ids[::-1], skip_special_tokens=False)]


def png() -> bytes:
    chunk = lambda k, b: struct.pack(">I", len(b)) + k + b + struct.pack(">I", zlib.crc32(k + b))
    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", b"\0" * 13) + chunk(b"IDAT", zlib.compress(b"\0")) + chunk(b"IEND", b"")


GIF = b"GIF89a\x01\0\x01\0\x80\0\0" + b"\0" * 6 + b",\0\0\0\0\x01\0\x01\0\0\x02\x02D\x01\0;"


def test_media_sniffing_and_carving(spark):
    wav = media.wav(b"abcd")
    cases = [(1, png(), "image/gif"), (2, GIF, "image/gif"), (3, b"noise" + png() + b"RIFF" + GIF, "image/png"), (4, wav[:-1], "audio/wav"), (5, b"", None), (6, None, None), (7, b"BM GIF89a P5 1 %PDF-", None), (8, zlib.compress(b"x"), None), (2, GIF, "image/gif")]
    df = spark.createDataFrame(cases, "k int, media binary, declared_type string")
    seen = media.sniff(df)
    kinds = [r["media_type"] for r in seen.orderBy("k").collect()]
    assert kinds == ["image/png", "image/gif", "image/gif", "application/octet-stream", "application/octet-stream", "empty", None, "application/octet-stream", "application/octet-stream"]
    carved = {(r["k"], r["media_type"]): bytes(r["carved"]) for r in media.carve(seen).collect()}
    assert carved == {(3, "image/png"): png(), (3, "image/gif"): GIF}


def test_many_starts_without_an_end_take_linear_time():
    import time

    began = time.time()
    assert media.find_media(b"%PDF-1.4 " * 400_000) == []
    assert time.time() - began < 20
    whole = b"%PDF-1.4\nx\nstartxref\n9\n%%EOF"
    assert media.find_media(b"%PDF-" * 3 + b"%%EOF" + whole) == [(20, len(whole), "application/pdf")]


def test_media_digests(docs, none):
    got = {r["doc_id"]: r for r in media.media_digests(docs).collect()}
    for doc, text in enumerate(TEXTS):
        b = (text or "").encode()
        p = b + bytes(-len(b) % 64 or (0 if b else 64))
        r = got[doc]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert r["media_bytes"] == len(media.wav(p)) and r["media_sha256"] == hashlib.sha256(media.wav(p)).hexdigest()
    assert got[5]["feature"] == got[6]["feature"] and {r["n_carved"] for r in got.values()} == {0}
    pgm = "P5 2 2 255 abcd"
    odd = media.media_digests(docs.limit(1).withColumn("text", F.lit(f"see {pgm} and %PDF-"))).first()
    assert (odd["n_carved"], odd["carved_sha256"]) == (1, hashlib.sha256(pgm.encode()).hexdigest())
    assert media.media_digests(none).count() == 0


def plain_fingerprint(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    hashes = [xxhash.xxh64_intdigest(" ".join(words[i : i + 3]).encode(), 42) for i in range(max(1, len(words) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def classes(nodes, links):
    up = {n: n for n in nodes}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}


def test_simhash(docs, none):
    got = {r["doc_id"]: r for r in simhash.near_duplicates(docs).collect()}
    fp = {i: plain_fingerprint(t) for i, t in enumerate(TEXTS)}
    want = classes(fp, [(a, b) for a in fp for b in fp if a < b and (fp[a] ^ fp[b]).bit_count() <= 2])
    assert {i: (got[i]["fingerprint"], got[i]["component_id"]) for i in fp} == {i: (f"{fp[i]:016x}", want[i]) for i in fp}
    assert simhash.near_duplicates(none).count() == 0


@pytest.mark.parametrize("cell_rows", [2, 64])

def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_simhash_broadcasts_nothing_that_grows(spark, docs, monkeypatch):
    """What is broadcast passes through the driver's heap: small tables are merged too, so that larger ones are."""
    plans = []

    def seen(df, name, keep=False):
        plans.append(plan_of(df))
        return real(df, name, keep)

    real = simhash.materialise
    monkeypatch.setattr(simhash, "materialise", seen)
    monkeypatch.setattr(components, "materialise", seen)
    many = docs.select("doc_id", "text").unionByName(spark.range(1000, 1301).selectExpr("id as doc_id", "'one copy of many, dealt apart' as text"))
    got = {r["doc_id"]: r for r in simhash.near_duplicates(many).collect()}
    assert not [p for p in plans if "BroadcastHashJoin" in p or "BroadcastNestedLoopJoin" in p]
    rows = many.collect()
    assert len(got) == len(rows)
    least, copies = {}, Counter()
    for r in rows:
        fp = f"{simhash.fingerprint(r['text'] or ''):016x}"
        least[fp] = min(r["doc_id"], least.get(fp, r["doc_id"]))
        copies[fp] += 1
    assert max(copies.values()) > 300
    for r in rows:
        own = got[r["doc_id"]]
        assert own["fingerprint"] == f"{simhash.fingerprint(r['text'] or ''):016x}" and own["n_copies"] == copies[own["fingerprint"]] and own["component_id"] <= least[own["fingerprint"]]


def test_links_in_small_and_crowded_cells(spark, cell_rows):
    made = {0, (1 << 64) - 1}
    for _ in range(6):
        base = RNG.getrandbits(64)
        made |= {base ^ (1 << RNG.randrange(64)) ^ (1 << RNG.randrange(64)) for _ in range(15)} | {base}
    made = sorted(made)
    df = spark.createDataFrame([(simhash.signed(x),) for x in made], "fp long")
    got = {(r["node"] % (1 << 64)): r["component"] % (1 << 64) for r in components.components(simhash.links(df, cell_rows=cell_rows)).collect()}
    want = classes(made, [(a, b) for a in made for b in made if a < b and (a ^ b).bit_count() <= 2])
    groups = defaultdict(set)
    for x in made:
        groups[got.get(x, x)].add(x)
    expect = defaultdict(set)
    for x in made:
        expect[want[x]].add(x)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, expect.values()))


def repeats(spark):
    base = ["".join(RNG.choice("ab ") for _ in range(600)) for _ in range(3)]
    out = ["", None, "x" * 3000, "x" * 199, "y" * 200, "é" * 150, "ab" * 300]
    for _ in range(60):
        t = list(RNG.choice(base))
        for _ in range(RNG.randrange(4)):
            t[RNG.randrange(len(t))] = RNG.choice("abé")
        out.append("".join(t)[RNG.randrange(80) :])
    return [*out, out[-1], out[-1]]


@pytest.mark.parametrize(("crowded", "limit", "most"), [(3, None, None), (1024, None, None), (3, 4, None), (1024, 4, None), (2, None, 2), (2, 4, 3)])
def test_suffix_dedup(spark, crowded, limit, most, monkeypatch):
    monkeypatch.setattr(suffixes, "NAMED", 10_000 if crowded == 3 else 2)
    texts = repeats(spark)
    df = spark.createDataFrame(pd.DataFrame({"doc_id": range(len(texts)), "text": texts, "region": 1, "kept": "q"}))
    plain = suffixes.repeated_spans
    monkeypatch.setattr(suffixes, "repeated_spans", lambda rows, length: plain(rows, length, crowded=crowded, limit=limit, most=most))
    got = {r["doc_id"]: (r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffixes.repeat_digests(df).collect()}
    want = suffixes.brute_force([(t or "").encode() for t in texts])
    assert got == dict(enumerate(want))
    assert suffixes.repeat_digests(df.where("false")).count() == 0


def vanishing(rng):
    """Two different strings of bytes whose polynomial hashes agree, whatever the place, modulo 2**64 under the base:
    a small combination of its powers that is a multiple of 2**64, found by reducing a lattice."""
    n, size = 14, 1 << 64
    powers = [pow(suffixes.BASE, i, size) for i in range(n)]
    rows = [[int(i == j) for j in range(n)] + [powers[i] << 40] for i in range(n)] + [[0] * n + [size << 40]]
    reduced = lll(rows)
    found = next(r[:n] for r in reduced if any(r[:n]) and r[n] == 0 and max(map(abs, r[:n])) < 60)
    assert sum(c * p for c, p in zip(found, powers, strict=True)) % size == 0
    middle = [80] * n
    return bytes(middle), bytes(m + c for m, c in zip(middle, found, strict=True))


def lll(rows):
    """Lenstra, Lenstra and Lovász's reduction of an integer basis, in fractions."""
    from fractions import Fraction

    dot = lambda a, b: sum(x * y for x, y in zip(a, b, strict=True))
    b = [r[:] for r in rows]

    def orthogonal():
        star, mu = [], [[Fraction(0)] * len(b) for _ in b]
        for i, r in enumerate(b):
            v = [Fraction(x) for x in r]
            for j, s in enumerate(star):
                mu[i][j] = dot(r, s) / dot(s, s) if any(s) else Fraction(0)
                v = [x - mu[i][j] * y for x, y in zip(v, s, strict=True)]
            star.append(v)
        return star, mu

    star, mu = orthogonal()
    k = 1
    while k < len(b):
        for j in range(k - 1, -1, -1):
            if (q := round(mu[k][j])):
                b[k] = [x - q * y for x, y in zip(b[k], b[j], strict=True)]
                star, mu = orthogonal()
        if dot(star[k], star[k]) >= (Fraction(3, 4) - mu[k][k - 1] ** 2) * dot(star[k - 1], star[k - 1]):
            k += 1
        else:
            b[k], b[k - 1] = b[k - 1], b[k]
            star, mu = orthogonal()
            k = max(k - 1, 1)
    return b


def test_equal_polynomial_hashes_are_not_taken_as_repeats(spark):
    one, other = vanishing(RNG)
    text = lambda n: "".join(RNG.choice("cdefgh") for _ in range(n))
    anchors = {0, 1}
    while len(anchors) > 1:  # until both have their anchor in what they share
        head, tail = text(80), text(120 - len(one))
        texts = [head + x.decode("latin-1") + tail for x in (one, other)]
        anchors = {int(suffixes.regions(t.encode(), np.array([0, 200]), b"k")[4][0]) for t in texts}
    prefix = [suffixes.Prefixes(np.frombuffer(t.encode(), np.uint8)) for t in texts]
    assert texts[0] != texts[1] and len(texts[0].encode()) == 200 and prefix[0].of(np.array([0]), 200) == prefix[1].of(np.array([0]), 200)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = [(r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffixes.repeat_digests(df).orderBy("doc_id").collect()]
    assert got == suffixes.brute_force([t.encode() for t in texts]) and {r[:2] for r in got} == {(0, 0)}


def test_windows_do_not_depend_on_the_lot(monkeypatch):
    core = bytes(RNG.choice(b"ab") for _ in range(500))
    blobs, place, windows, group = [], [], [], []
    for k in range(40):
        text = bytearray(core)
        for _ in range(RNG.randrange(4)):
            text[RNG.randrange(500)] = RNG.choice(b"abc")
        at = RNG.randrange(60)
        blobs.append(bytes(text[at : at + 400]))
        place.append(200 - at)
        windows.append(201)
        group.append(k // 20)
    args = blobs, np.array(place), np.array(windows), np.array(group)
    found = lambda: {(int(r), w) for r, a, b in zip(*suffixes.repeated_windows(*args), strict=True) for w in range(a, b + 1)}
    whole = found()
    monkeypatch.setattr(suffixes, "WINDOWS", 37)
    assert found() == whole
    # only windows with their anchor at the same place are looked for
    count = Counter((g, p - w, t[w : w + 200]) for g, p, t in zip(group, place, blobs, strict=True) for w in range(201) if 0 <= p - w <= 160)
    want = {(k, w) for k, (g, p, t) in enumerate(zip(group, place, blobs, strict=True)) for w in range(201) if 0 <= p - w <= 160 and count[g, p - w, t[w : w + 200]] > 1}
    assert {(r, w) for r, w in whole if 0 <= place[r] - w <= 160} == want


def test_suffix_sort_orders_suffixes():
    text = np.frombuffer(bytes(RNG.choice(b"ab") for _ in range(400)), np.uint8)
    start = np.arange(0, 300, 3)
    limit = np.minimum(len(text) - start, 60)
    group = np.repeat([0, 1], 50)
    order = suffixes.suffix_sort(text, suffixes.Prefixes(text), start, limit, group)
    for g in (0, 1):
        own = [text[start[i] : start[i] + limit[i]].tobytes() for i in order[group[order] == g]]
        assert own == sorted(own)


def test_arc_versions_and_errors():
    v2 = packing and warc.arc_version_block(2, "n", "20200101000000") + b"\n" + warc.arc_record(2, "http://a", "20200101000000", "text/html", b"body\n\nmore", 9, "n")
    assert [r["block"] for r in warc.parse_arc(v2)] == [b"body\n\nmore"]
    v1 = warc.arc_version_block(1, "n", "20200101000000") + b"\n" + warc.arc_record(1, "http://a", "20200101000000", "text/html", b"", 9, "n")
    assert [r["block"] for r in warc.parse_arc(v1)] == [b""]
    assert next(warc.parse_arc(v2[:-8]))["error"] == "length"
    assert next(warc.parse_arc(v1.replace(b"text/html 0", b"text/html")))["error"] == "header"
    assert next(warc.parse_arc(b"junk"))["error"] == "no version block"


def test_warc_repeats_over_partitions(spark, tmp_path):
    rows = [(i if i % 5 else None, f"http://p/{i}", f"<p>{i}</p>" * 40) for i in range(50)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)
    got = warc.convert_pages(df.unionByName(df), f"file://{tmp_path}/twice", max_bytes=1500).collect()
    assert Counter(r["record_type"] for r in got) == {"response": 50, "revisit": 50}
    assert len({r["record_id"] for r in got}) == 100
    assert all(r["refers_to"] == r["page_id"] for r in got if r["record_type"] == "revisit")
    files = [f for f in (tmp_path / "twice").iterdir() if f.name.startswith("part-")]
    assert len(files) > 5 and all(f.stat().st_size < 4000 for f in files)
    inside = [m for f in files for m in warc.members(f.read_bytes()) if m]
    assert len(inside) == 100 and all(len(list(warc.parse_warc(m))) == 1 for m in inside)  # a record a member
    import gzip

    assert sum(gzip.decompress(f.read_bytes()).count(b"WARC/1.1\r\n") for f in files) == 100


def test_warc_carries_bytes(spark, tmp_path):
    block = b"HTTP/1.1 200 OK\r\nContent-Type: image/png\r\nX-Name: caf\xe9\r\nX-Page-Id: 4\r\n\r\n" + png()
    plain = bytes(range(256))
    arc = warc.arc_version_block(2, "n", "20200101000000") + b"".join(b"\n" + warc.arc_record(2, u, "20200101000000", k, b, 9, "n") for u, k, b in (("http://a", "image/png", block), ("dns:a", "text/dns", plain)))
    arcs = spark.createDataFrame([("n", bytearray(arc))], "archive string, content binary")
    records = warc.arcs_to_records(arcs)
    warc.write_warcs(warc.with_revisits(records), f"file://{tmp_path}/bytes")
    got = {r["uri"]: r for r in warc.read_warcs(spark, f"file://{tmp_path}/bytes").collect()}
    assert bytes(got["http://a"]["payload"]) == png() and got["http://a"]["record_type"] == "response" and got["http://a"]["page_id"] == 4
    assert bytes(got["dns:a"]["payload"]) == plain and got["dns:a"]["record_type"] == "resource"
    assert bytes(records.where("uri = 'http://a'").first()["http_head"]) + png() == block


@pytest.mark.parametrize("least", [0, 5])
def test_warc_round_trip(spark, least):
    html = ["<p>a</p>", "<p>a</p>", None, "", "é\r\n\r\nWARC/1.1\r\n", "<p>a</p>", "ab", "ab"]
    urls = ["http://a/ b", None, "", "http://x\n", *["http://y"] * 4]
    rows = [(9 - i, u, h, "clash") for i, (u, h) in enumerate(zip(urls, html, strict=True))]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, payload string")
    got = {r["page_id"]: r for r in warc.convert_pages(df, min_bytes=least).collect()}
    first: dict[bytes, int] = {}
    for page, _, h, _ in sorted(rows):
        b = (h or "").encode()
        keep = first.setdefault(b, page) if len(b) >= least else page
        r = got[page]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(b), base64.b32encode(hashlib.sha1(b).digest()).decode())
        assert (r["record_type"], r["refers_to"]) == (("response", None) if keep == page else ("revisit", keep))
    assert warc.convert_pages(df.where("false")).count() == 0
    unnamed = df.withColumn("page_id", F.lit(None).cast("long"))
    assert warc.convert_pages(unnamed).where("page_id is null").count() == len(rows)


@pytest.mark.parametrize("pass_bytes", [200, 1 << 20])
def test_top_k_with_odd_vectors(spark, pass_bytes):
    made = [(i, [RNG.choice([-1.0, 0.25, 0.5]) for _ in range(20)], "c") for i in range(300)] + [(300, None, "c"), (None, [0.5] * 20, "c"), (301, [None] * 20, "c"), (302, [float("nan")] * 20, "c"), (303, [float("inf")] * 20, "c"), (350, [0.0] * 20, "c")]
    df = spark.createDataFrame(made, "vec_id long, embedding array<double>, ids string")
    vectors = topk.quantised(df)
    got = defaultdict(list)
    for r in topk.top_k(vectors, vectors.where("vec_id % 50 = 0"), 5, candidates=64, query_rows=3, step=6, pass_bytes=pass_bytes).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    usable = {i: np.floor(256 * np.array(v)).astype(int) for i, v, _ in made if i is not None and (i < 300 or i == 350)}
    for q in [x for x in usable if x % 50 == 0]:
        want = sorted(((-int(usable[q] @ v), i) for i, v in usable.items() if i != q))[:5]
        assert got[q] == [(i, -s) for s, i in want]
    assert topk.top_k(vectors.where("false"), vectors.where("false"), 5).count() == 0
    twice = vectors.unionByName(vectors)
    again = topk.top_k(twice, twice.where("vec_id % 50 = 0"), 5, candidates=64, query_rows=3, pass_bytes=pass_bytes).where("query_id = 50").orderBy("rank").collect()
    want = sorted((-int(usable[50] @ v), i) for i, v in usable.items() for _ in "12" if i != 50)[:5]
    assert [(-r["score"], r["vec_id"]) for r in again] == want


def test_top_k_of_huge_components(spark):
    made = [(i, [RNG.randrange(-(1 << 30), 1 << 30) for _ in range(8)]) for i in range(60)] + [(60 + i, [(1 << 29) + (i == 3)] * 8) for i in range(5)]
    vectors = spark.createDataFrame(made, "vec_id long, v array<long>")
    got = [(r["score"], r["vec_id"]) for r in topk.top_k(vectors, vectors.where("vec_id = 60"), 5, candidates=16).orderBy("rank").collect()]
    v = dict(made)
    want = sorted((-sum(a * b for a, b in zip(v[60], v[i], strict=True)), i) for i in v if i != 60)[:5]
    assert got == [(-s, i) for s, i in want]


def test_quality_learns_and_scores_all(spark, docs):
    good = ["The " + " ".join(RNG.choice(["house", "river", "stone", "walks", "sees"]) for _ in range(30)) + "." for _ in range(120)]
    bad = [" ".join(RNG.choice(["HOUSE!!", "river###", "stone$$$"]) for _ in range(30)) for _ in range(120)]
    model = quality.fit(good[:100] + bad[:100], [1] * 100 + [0] * 100, epochs=40)
    places = quality.Places(model.rows)
    scores = model.scores(np.stack([model.pooled(t, places) for t in good[100:] + bad[100:]]))
    assert scores[:20].min() > scores[20:].max()
    got = quality.score(docs, model).collect()
    assert len(got) == len(TEXTS) and all(0 <= r["score"] <= 1 for r in got)
    assert all(abs(r["score"] - model.scores(model.pooled(TEXTS[r["doc_id"]] or "", places)[None])[0]) < 1e-6 for r in got)
    again = quality.score(docs.unionByName(docs), model).collect()
    assert Counter((r["doc_id"], r["score"]) for r in again) == Counter({(r["doc_id"], r["score"]): 2 for r in got})
    # calibration: the temperature's loss on rows it was fitted to is no worse than without it
    assert 0.25 <= model.temperature <= 8
    mixed = quality.fit([RNG.choice(good) + RNG.choice(bad) for _ in range(200)], [RNG.randrange(2) for _ in range(200)], epochs=60)
    unsure = mixed.scores(np.stack([mixed.pooled(t, quality.Places(mixed.rows)) for t in good[:40]]))
    assert mixed.temperature > 1 and unsure.min() > 0.02 and unsure.max() < 0.98  # nothing to learn: no sure scores
    assert quality.score(docs.where("false"), model).count() == 0
    labels = spark.createDataFrame([], "doc_id long, quality int")
    assert {r["score"] for r in quality.quality_scores(docs, labels).collect()} == {0.5}


def test_languages(spark, docs):
    samples = {"aa": ["abab baba abba baab " * 20], "cc": ["cdcd dcdc cddc dccd " * 20]}
    known = language.Languages(samples)
    got = {r["doc_id"]: r for r in language.predict(spark.createDataFrame([(1, "abba abab"), (2, "dcdc cdcd"), (3, None), (4, "123 !!"), (5, ""), (6, "abab " * 3000)], "doc_id long, text string"), known).collect()}
    assert [got[i]["lang_pred"] for i in range(1, 7)] == ["aa", "cc", "und", "und", "und", "aa"]
    signs = spark.createDataFrame([(1, "½ ① ²"), (2, "Ⅷ 42 _"), (3, "½ a")], "doc_id long, text string")
    assert [r["lang_pred"] for r in language.predict(signs, known).orderBy("doc_id").collect()] == ["und", "und", "aa"]
    assert {r["lang_pred"] for r in language.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_samples_are_whole_rows(spark):
    ids = [i for i in range(200) if zlib.crc32(str(i).encode()) % 5]
    rows = [(i, "abc " * 300 if i % 7 else "abc " * 5000, "aa") for i in ids[:60]] + [(i, "xyz " * 9000, "bb") for i in ids[60:63]]
    taken = {}
    plain = language.Languages
    language.Languages = lambda samples: taken.update(samples) or plain({})
    try:
        language.learn(spark.createDataFrame(rows, "doc_id long, text string, lang string"), sample_rows=30, row_chars=1500)
    finally:
        language.Languages = plain
    assert taken == {"aa": ["abc " * 300] * 30, "bb": ["xyz " * 9000]}


def test_cross_parsing_counts_longest_phrases():
    known = language.Languages({"a": ["abcabd"], "b": ["zz"]})
    text = "abdabcabxabz"
    parts, k = 0, 0
    sample = "abcabd"
    while k < len(text):
        n = 1
        while k + n < len(text) and text[k : k + n + 1] in sample:
            n += 1
        parts, k = parts + 1, k + n
    assert known.phrases([known.codes(text)])[0][0] == parts


@pytest.mark.parametrize("stretch", [1, 3, 16, 1000])
def test_phrases_go_on_over_stretches(stretch):
    rng = random.Random(8)
    text = lambda n: "".join(rng.choice("aab cé") for _ in range(n))
    known = language.Languages({name: [text(300)] for name in "xyz"})
    texts = [known.codes(text(rng.randrange(1, 120))) for _ in range(12)] + [known.codes("aaaa" * 40 + "zq" * 9)]
    stretches, after, owner = [], [], []
    for i, t in enumerate(texts):
        for at in range(0, len(t), stretch):
            after.append(len(stretches) - 1 if at else -1)
            stretches.append(t[at : at + stretch])
            owner.append(i)
    got = np.stack([np.bincount(owner, p, len(texts)) for p in known.phrases(stretches, after)])
    assert (got == known.phrases(texts)).all()


def test_scripts_of_many_letters(spark):
    rng = random.Random(5)
    words = lambda first, n: ["".join(chr(first + rng.randrange(n)) for _ in range(3)) for _ in range(300)]
    han, hangul, latin, yi = words(0x4E00, 900), words(0xAC00, 900), words(0x61, 26), words(0xA000, 300)
    line = lambda own, n: " ".join(rng.choice(own) for _ in range(n))
    known = language.Languages({"en": [line(latin, 2000)], "ii": [line(yi, 8000)], "ko": [line(hangul, 2000)], "zh": [line(han, 2000)]})
    df = spark.createDataFrame([(i, line((latin, hangul, han)[i % 3], 40)) for i in range(60)], "doc_id long, text string")
    got = {r["doc_id"]: r["lang_pred"] for r in language.predict(df, known).collect()}
    assert got == {i: ("en", "ko", "zh")[i % 3] for i in range(60)}


@pytest.mark.parametrize("dense", [0, 3, 10_000])
def test_phrases_do_not_depend_on_the_layout(dense):
    rng = random.Random(6)
    text = lambda n: "".join(chr(0x4E00 + int(rng.expovariate(0.1))) for _ in range(n))
    samples = {name: [text(800), text(400)] for name in "ab"}
    known, asked = language.Languages(samples, dense), [text(rng.randrange(1, 90)) for _ in range(20)]
    for name, counts in zip("ab", known.phrases([known.codes(t) for t in asked]), strict=True):
        for t, count in zip(asked, counts, strict=True):
            parts, k = 0, 0
            while k < len(t):
                n = 1
                while k + n < len(t) and any(t[k : k + n + 1] in s for s in samples[name]):
                    n += 1
                parts, k = parts + 1, k + n
            assert count == parts


def test_a_model_takes_few_bytes_a_character():
    """Each Python worker holds it: a table of all states by all letters took over 200 bytes a character."""
    rng = random.Random(9)
    samples = {name: ["".join(rng.choice("abcdefghijklmnopqrstuvwxyzäöüßéèêçñóúí ") for _ in range(20_000))] for name in "xyz"}
    known = language.Languages(samples)
    held = sum(x.nbytes for x in vars(known).values() if isinstance(x, np.ndarray))
    assert held < 2 * 0x110000 + 40 * 60_000
    plain = lambda text, sample: next(iter(language.Languages({"a": [sample]}).phrases([language.Languages({"a": [sample]}).codes(text)])))[0]
    assert plain("xabcab", "abcab") == 2  # a letter that no sample has, then the rest as one phrase


def test_licenses(spark, docs):
    mit = licenses.TEMPLATES["mit"]
    near = mit.replace("merge, publish, ", "merge ")
    texts = ["x " * 50 + mit, "before. " + near + " after", "Released under the MIT License.", "released UNDER the mit\n license", "under the MIT License", "", None, (LONG + " ") * 3 + "Licensed under CC BY-NC 4.0. " + LONG, mit[: len(mit) // 2]]
    df = spark.createDataFrame([(i, t, "w") for i, t in enumerate(texts)], "doc_id long, text string, words string")
    got = {(r["doc_id"], r["license"]): r["containment"] for r in licenses.scan_licenses(df).collect()}
    assert set(got) == {(0, "mit"), (1, "mit"), (2, "mit-line"), (3, "mit-line"), (7, "cc-by-nc-4.0-line")}
    assert got[0, "mit"] == 1 and 0.8 <= got[1, "mit"] < 1
    assert licenses.scan_licenses(df.where("false")).count() == 0


def plain_containment(template: str, text: str) -> float:
    """The share of the template's shingles that the best window of the text holds, of all that the bands may look at."""
    words = lambda t: re.findall(r"[^\W_]+", t.lower())
    shingles = lambda w: [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    own, there = set(shingles(words(template))), shingles(words(text))
    width, stride = -(-3 * len(own) // 2), -(-len(own) // 2)
    return max((len(own & set(there[at : at + width])) / len(own) for at in range(0, max(1, len(there)), stride)), default=0.0)


def test_license_recall_against_brute_force(spark):
    rng, texts = random.Random(3), []
    for k in range(160):
        words = rng.choice(list(licenses.TEMPLATES.values())).split()
        for _ in range(rng.randrange(6)):
            words[rng.randrange(len(words))] = rng.choice(["x", "the", "and", ""])
        texts.append(" ".join(["pre"] * rng.randrange(200) + words + ["post"] * rng.randrange(200)) if k % 8 else " ".join(words))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {(r["doc_id"], r["license"]): r["containment"] for r in licenses.scan_licenses(df).collect()}
    want = {(i, name): c for i, t in enumerate(texts) for name, own in licenses.TEMPLATES.items() if (c := plain_containment(own, t)) >= 0.8}
    assert len(want) > 60 and set(got) <= set(want) and len(got) >= 0.9 * len(want)
    assert all(abs(c - want[k]) < 1e-9 for k, c in got.items() if c == 1) and all(c <= want[k] + 1e-9 for k, c in got.items())
    nameless = licenses.scan_licenses(df.withColumn("doc_id", F.lit(None).cast("long"))).collect()
    assert {(r["doc_id"], r["license"]) for r in nameless} == {(None, name) for _, name in got}


def test_long_templates_at_any_depth(spark):
    long = {k: t for k, t in licenses.TEMPLATES.items() if len(t.split()) > 10}
    keys, depths = sorted(long), range(0, 301, 3)
    df = spark.createDataFrame([(1000 * k + at, "x " * at + long[name] + " y" * 120) for k, name in enumerate(keys) for at in depths], "doc_id long, text string")
    got = {r["doc_id"]: r for r in licenses.scan_licenses(df).where("containment = 1").collect() if r["license"] == keys[r["doc_id"] // 1000]}
    assert set(got) == {1000 * k + at for k in range(len(keys)) for at in depths}
    assert all(r["first_word"] <= r["doc_id"] % 1000 for r in got.values())


def test_license_scan_is_native(spark, docs):
    plan = licenses.scan_licenses(docs)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def test_pipeline_stages(spark):
    import corpus_pipeline
    from picrank.llm.common import materialise

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = materialise(stage(spark, docs, sf), "stage")
        if name == "SimHash near-dedup":
            texts = {r["doc_id"]: r["text"] for r in before.collect()}
            fp = {i: plain_fingerprint(t) for i, t in texts.items()}
            want = classes(fp, [(a, b) for a in fp for b in fp if a < b and (fp[a] ^ fp[b]).bit_count() <= 2])
            assert {r["doc_id"] for r in docs.collect()} == set(want.values())
        if name == "suffix-array dedup":
            rows = before.orderBy("doc_id").collect()
            removed = {r["doc_id"]: w[0] for r, w in zip(rows, suffixes.brute_force([r["text"].encode() for r in rows]), strict=True)}
            assert all(len(r["text"].encode()) <= len(texts[r["doc_id"]].encode()) - removed[r["doc_id"]] for r in docs.collect())
        if name != "best-fit packing":
            assert docs.columns == corpus_pipeline.COLUMNS and docs.count() <= before.count()
    assert Counter(r["doc_id"] for r in docs.collect()).keys() == {r["doc_id"] for r in before.collect()}


def stage(name):
    import corpus_pipeline

    return dict(corpus_pipeline.STAGES)[name]


def test_pipeline_stages_on_odd_tables(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    plain = spark.read.parquet(f"{sf}/documents.parquet")
    first = plain.where("length(text) > 1500").limit(1)
    odd = spark.createDataFrame([(None, None, None, None, None), (None, "", "en", None, 0), (10**9, " \n ", None, "s", 3), (10**9 + 1, "42 ½", "en", "s", 4)], first.schema)
    docs = plain.unionByName(odd).unionByName(first).unionByName(first.withColumn("doc_id", F.lit(None).cast("long")))
    for c in ("score", "predicted", "lang_pred", "kept", "kept_id", "region", "piece", "th", "blob", "fp", "block"):
        docs = docs.withColumn(c, F.lit("clash"))
    n, empty = docs.count(), docs.where("false")
    twice = first.first()["doc_id"]
    for name, f in corpus_pipeline.STAGES:
        got = f(spark, docs, sf)
        if name == "best-fit packing":
            pieces = got.collect()
            assert sum(r["start"] == 0 for r in pieces) == n and f(spark, empty, sf).count() == 0
            continue
        assert got.columns == corpus_pipeline.COLUMNS and f(spark, empty, sf).count() == 0
        left = Counter(r["doc_id"] for r in got.collect())
        if name == "quality classifier":
            assert left[twice] in (0, 2)  # both rows have one score
        if name == "language ID":
            assert left[twice] == 2 and not left[10**9] and not left[10**9 + 1] and left[None] == 1  # no letter, no language
        if name == "SimHash near-dedup":
            assert left[twice] + left[None] <= 3 and max(left.values()) <= 2
        if name == "suffix-array dedup":
            texts = {r["doc_id"]: r["text"] for r in got.collect()}
            assert sum(left.values()) == n and texts[twice] == "" and texts[10**9] == " \n "


def test_pipeline_quality_and_language_decide_as_their_models(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.train(docs, labels)
    rows, places = docs.collect(), quality.Places(model.rows)
    kept = {r["doc_id"] for r in rows if model.scores(model.pooled(r["text"] or "", places)[None])[0] >= 0.3}
    assert {r["doc_id"] for r in stage("quality classifier")(spark, docs, sf).collect()} == kept
    known = language.learn(docs)
    got = {r["doc_id"]: r["lang"] for r in stage("language ID")(spark, docs.withColumn("lang", F.lit(None).cast("string")).unionByName(docs.where("false")), sf).collect()}
    assert got == {}  # nothing to learn from: no language
    got = {r["doc_id"]: r["lang"] for r in stage("language ID")(spark, docs, sf).collect()}
    short = [r for r in rows if r["lang"] is None and r["text"] and len(r["text"]) < 1500 and any(map(str.isalpha, r["text"]))]
    for r in short:  # one stretch: the plain greedy parse of each language
        cost = known.phrases([known.codes(r["text"])])[:, 0]
        assert got[r["doc_id"]] == known.names[int(cost.argmin())]
    assert set(got) == {r["doc_id"] for r in rows if any(map(str.isalpha, r["text"] or ""))}


def test_pipeline_packing_holds_every_token(spark):
    from tokenizers import Tokenizer

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    tok = Tokenizer.from_file(queries.vocabulary("byte_bpe_50k.json"))
    got = stage("best-fit packing")(spark, docs, "").collect()
    sizes = {r["doc_id"]: len(tok.encode(r["text"] or "", add_special_tokens=False).ids) + 1 for r in docs.collect()}
    own = Counter()
    for r in got:
        own[r["doc_id"]] += r["length"]
    assert own == Counter(sizes)
    used = defaultdict(list)
    for r in got:
        used[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in used.values():
        ends = [a + n for a, n in sorted(places)]
        assert [a for a, _ in sorted(places)] == [0, *ends[:-1]] and ends[-1] <= 2048
    assert len(used) >= -(-sum(sizes.values()) // 2048)


def test_pipeline_near_dedup_merges_what_is_kept(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    last = stage("SimHash near-dedup")(spark, docs, "")
    assert "SortMergeJoin" in next(line for line in plan_of(last).splitlines() if "LeftSemi" in line)
