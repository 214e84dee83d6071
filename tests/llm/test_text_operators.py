"""Operators on documents: brute-force twins on the small table, and edge cases."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from sixway.llm import charngram_language as lang
from sixway.llm import disclosure, markov_secrets, minmax_dedup, quality_bands, queries, soft_mixing, streaming_viterbi, token_frames
from sixway.llm.components import components, joined_further

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, kept boolean, rate double"
LONG = "lorem ipsum dolor sit amet " * 20_000


def edge_docs(spark):
    """Nulls, empties, repeated rows, ties, a very long text, and columns that clash with results."""
    texts = [None, "", "   \n\t ", "one", "same text here for all to see and read now", "same text here for all to see and read now", LONG, "é" * 300, "<|endoftext|> ▁ token = \"abcdef123456\"", "12 4111 1111 1111 1111 a.b@c.de +1 (555) 555-0100 10.0.0.1"]
    rows = [(i, t, None if i % 3 else "en", None, None, 0.5, None, 2.0) for i, t in enumerate(texts)]
    return spark.createDataFrame([*rows, rows[4]], SCHEMA)


def empty_docs(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}


def test_quality_against_brute_force(docs, texts):
    for r in quality_bands.quality_bands(docs).collect():
        t = texts[r["doc_id"]]
        w = WORD.findall(t)
        three = Counter(zip(w, w[1:], w[2:]))
        covered = {j + k for j in range(len(w) - 2) if three[tuple(w[j : j + 3])] > 1 for k in range(3)}
        seen, dup = set(), 0
        for line in t.split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(covered))
        assert r["base_failed"] == (len(w) < 50 or 100 * len(covered) > 50 * len(w))
        assert not (r["kept"] and r["base_failed"])


def test_quality_bands_reject_by_ratio(spark, docs, texts):
    import base64

    import zstandard

    pack, rng = zstandard.ZstdCompressor(level=1), np.random.default_rng(1)
    bands = quality_bands.Bands()
    assert quality_bands.verdict(b"spam " * 4000, bands, pack)[2] == "repetitive"
    assert quality_bands.verdict(rng.bytes(200), bands, pack)[2] == ""  # too short to be judged
    prose = [t for t in texts.values() if len(t) > 1500 and " | " not in t and not re.search(r"[#*$%&]{3}", t) and len(set(WORD.findall(t))) > 0.5 * len(WORD.findall(t))]
    assert len(prose) > 50
    # encoded data in words passes the base rules, whatever its length
    noise = [" ".join(base64.b64encode(rng.bytes(9)).decode() for _ in range(n)) for n in (60, 200, 900, 4000)]
    hexes = [" ".join(rng.bytes(6).hex() for _ in range(n)) for n in (1500, 5000)]
    tables = [" ".join(w + "*#$%"[int(rng.integers(4))] * 3 for w in WORD.findall(t)) for t in prose if len(t) > 3000][:20]
    half = [prose[k] + " " + " ".join(base64.b64encode(rng.bytes(9)).decode() for _ in range(len(prose[k]) // 7)) for k in range(10)]
    joined = ["\n".join(prose[k : k + 12]) for k in range(0, 36, 12)]
    planted = {"clean": prose + joined, "incompressible": noise + hexes, "repetitive": tables, "mixed": half}
    rows = [(i, k, t) for i, (k, t) in enumerate((k, t) for k, ts in planted.items() for t in ts)]
    got = {r["doc_id"]: r for r in quality_bands.quality_bands(spark.createDataFrame([(i, t) for i, _, t in rows], "doc_id long, text string")).collect()}
    of = lambda kind: [got[i] for i, k, _ in rows if k == kind]
    assert all(r["kept"] for r in of("clean"))
    assert all(not r["base_failed"] and r["reason"] == "incompressible" for r in of("incompressible"))
    assert [(r["reason"], round(r["ratio"], 2)) for r in of("repetitive") if r["base_failed"] or r["reason"] not in ("repetitive", "chunks")] == []


def test_quality_bands_decide_on_the_table(spark):
    """Noise that the base rules let through goes, prose stays; verdicts equal a plain computation."""
    import zstandard

    table = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in table.select("doc_id", "text").collect()}
    got = quality_bands.quality_bands(table).collect()
    junk = {i for i, t in texts.items() if t and (t.count(" | ") > 0.2 * len(t.split()) or len(re.findall(r"[#*$%&]{3}", t)) > 0.2 * len(t.split()))}
    passed = [r for r in got if not r["base_failed"]]
    prose, noise = ([r for r in passed if (r["doc_id"] in junk) == flag] for flag in (False, True))
    assert all(r["kept"] for r in prose) and len(prose) > 700
    assert sum(not r["kept"] for r in noise) > 0.4 * len(noise) > 5
    assert {r["reason"] for r in got} >= {"", "base", "repetitive"}
    bands = quality_bands.Bands()
    for r in got:
        raw, why = (texts[r["doc_id"]] or "").encode(), ""
        size = lambda x: len(zstandard.compress(x, 1))
        for pieces, limits in (([raw], bands.document), ([raw[i : i + 4096] for i in range(0, len(raw), 4096)] if len(raw) > 4096 else [], bands.chunk)):
            bad = 0
            for x in pieces:
                fit = [b for b in limits if b.at_least <= len(x)]
                if fit and not fit[-1].low <= len(x) / size(x) <= fit[-1].high:
                    bad += len(x)
                    side = "repetitive" if len(x) / size(x) > fit[-1].high else "incompressible"
            if limits is bands.document:
                why = side if bad else ""
            elif bad > bands.bad_share * len(raw):
                why = why or "chunks"
        assert r["reason"] == ("base" if r["base_failed"] else why) and r["kept"] == (not r["base_failed"] and not why)


def test_token_files(spark, docs, texts):
    from tokenizers import Tokenizer

    path = queries._tokenizer("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    files = token_frames.write_token_files(docs, path, end_id=2, rows_per_file=60, frame_ids=1000)
    assert len(files.files) > 2
    at = 0
    for r in sorted(token_frames.read_token_files(spark, files).collect()):
        ids = [*tok.encode(texts[r["doc_id"]], add_special_tokens=False).ids, 2]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)


def test_added_tokens_are_the_library(spark):
    from tokenizers import Tokenizer

    path = queries._tokenizer("byte_bpe_50k.json")
    texts = ["<|endoftext|>", "a <|endoftext|> b", "x<|endoftext|>\n<|endoftext|>", "<|endoftext", "the end|> of <| text"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for ordinary in (False, True):
        tok = Tokenizer.from_file(path)
        tok.encode_special_tokens = ordinary
        got = {r["doc_id"]: np.frombuffer(r["ids"], "<u2").tolist() for r in token_frames.encode_ids(df, path, 2, ordinary).collect()}
        assert got == {i: [*tok.encode(t, add_special_tokens=False).ids, 2] for i, t in enumerate(texts)}
        assert (50256 in got[0]) is not ordinary


def test_token_frames_are_checked(tmp_path):
    p = tmp_path / "x"
    with open(p, "wb") as f:
        w = token_frames.FrameWriter(f, 2, frame_ids=10)
        for d in range(5):
            w.add(d, np.arange(d * 7, dtype="<u2").tobytes())
        w.close()
    import zstandard

    r = token_frames.FrameReader(open(p, "rb"))
    assert [r.document(k).tolist() for k in range(5)] == [list(range(d * 7)) for d in range(5)]
    whole = zstandard.ZstdDecompressor().stream_reader(open(p, "rb"), read_across_frames=True).read(1 << 20)
    assert whole == b"".join(np.arange(d * 7, dtype="<u2").tobytes() for d in range(5))
    raw = bytearray(p.read_bytes())
    raw[int(r.at[1]) + 8] ^= 255
    p.write_bytes(raw)
    broken = token_frames.FrameReader(open(p, "rb"))
    assert broken.document(1).tolist() == list(range(7))
    with pytest.raises(Exception):
        broken.document(2)


def test_unit_encoder_is_the_library():
    import random

    e = token_frames.UnitEncoder(queries._tokenizer("byte_bpe_50k.json"))
    rnd = random.Random(5)
    for _ in range(6000):
        x = "".join(rnd.choice(["a", "b'", "\n", "Word\nNext", ".\n", "\n ", "\r\n", "two.\nThree,", "l\n1 x", "'s", " ", "  ", "\n", "\t", "é", "9", "!", " ", " ", "\x1c", "x y", "中", "word."]) for _ in range(rnd.randint(1, 9)))
        assert np.frombuffer(e.encode(x), e.kind).tolist() == e.tok.encode(x, add_special_tokens=False).ids


def test_words_are_cut_beside_empty_lines_and_marks():
    e = token_frames.UnitEncoder(queries._tokenizer("byte_bpe_50k.json"))
    assert e._cut("a b\n\nc d\ne f") == ["a", "b\n\nc", "d", token_frames.LINE + "e", "f"]
    for x in ("a b\n\nc d\ne f", "été###\nmañana%%% word$$$ it's.'s 12.|", "\na\n b \nc\n", "x.\u0085y\nž\u0250z|", "#\n##\n\n## & a&b <x> \n'll"):
        assert np.frombuffer(e.encode(x), e.kind).tolist() == e.tok.encode(x, add_special_tokens=False).ids, x
    e.split = None  # a run of marks after Latin letters needs no cut by the library
    assert e._word("new###") and e._word("été%%%") and e._word(token_frames.LINE + "mañana.")


def test_language_held_out(spark, docs):
    held = queries.held_out(F.col("doc_id"))
    model = lang.train(docs.filter(~held))
    got = lang.predict(docs, model).join(docs.filter(held).select("doc_id", "lang"), "doc_id").collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in got]) > 0.95
    assert all(0 <= r["score"] <= 1 for r in got) and model.sparsity > 0.3


def test_secrets_against_brute_force(docs, texts):
    kinds = (("assign", re.compile(r"(?i:(password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"), 2, 6), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 20), ("hex", re.compile("[0-9a-f]+"), 0, 24))
    model = markov_secrets.train(docs)
    size, alphabet = len(markov_secrets.ALPHABET), markov_secrets.ALPHABET
    run = re.compile(f"{markov_secrets.RUN}{{{model.how.length},}}")

    def mean(w):
        return sum(model.ratios[alphabet.find(a) * size + alphabet.find(b)] for a, b in zip(w, w[1:])) / (len(w) - 1)

    planted = {-1: "the key kJ8s7Dq2LmX0pZr4TyVb91Qe is here, and 9f86d081884c7d659a2f too", -2: "é ünïcode AbC9xQ2zT7mK4wN1 end", -3: "internationalization_of_names 2024-01-02-0304 ------------------"}
    rows = docs.select("doc_id", "text").union(docs.sparkSession.createDataFrame(list(planted.items()), "doc_id long, text string"))
    got = markov_secrets.find_secrets(rows, model).select("row.doc_id", markov_secrets.joined(F.col("base")).alias("b"), markov_secrets.joined(F.col("spans")).alias("s"), markov_secrets.redacted(F.col("row.text"), F.col("spans")).alias("r")).collect()
    for r in got:
        t = (texts | planted)[r["doc_id"]]
        want = sorted((m.start(), i, k, m.end()) for i, (k, p, g, n) in enumerate(kinds) for m in p.finditer(t) if len(m[g]) >= n)
        assert r["b"] == ",".join(f"{k}:{s}:{e}" for s, _, k, e in want)
        more = [(m.start(), 3, "markov", m.end()) for m in run.finditer(t) if mean(m[0]) >= model.least and not any(s < m.end() and m.start() < e for s, _, _, e in want)]
        assert r["s"] == ",".join(f"{k}:{s}:{e}" for s, _, k, e in sorted(want + more))
        out, at = "", 0
        for s, _, _, e in sorted(want + more):
            out, at = (out + t[at:s] + "<secret>", e) if s >= at else (out, max(at, e))
        assert r["r"] == out + t[at:]
        assert ("markov" in r["s"]) == (r["doc_id"] in (-1, -2))


def test_secret_models_on_held_out_strings(spark, docs, texts):
    """Precision and recall on strings that neither the models nor the threshold have seen."""
    import base64
    import random

    rnd = random.Random(8)
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
    draw = lambda a, n: "".join(rnd.choice(a) for _ in range(n))
    secret = [draw(letters + "0123456789", rnd.randint(16, 48)) for _ in range(300)] + [base64.urlsafe_b64encode(rnd.randbytes(rnd.randint(12, 40))).decode() for _ in range(300)] + [draw("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", rnd.randint(16, 32)) for _ in range(100)]
    words = sorted({w for t in texts.values() for w in re.findall("[A-Za-z]{3,}", t)})
    usual = [rnd.choice("_-/").join(rnd.choice(words) for _ in range(rnd.randint(2, 5))) for _ in range(2000)] + [rnd.choice(words) + rnd.choice(words).title() + rnd.choice(words).title() for _ in range(1000)] + [f"{rnd.randint(10**15, 10**16)}" for _ in range(300)] + [f"{rnd.choice(words)}_{rnd.choice(words)}_{rnd.randint(0, 99)}" for _ in range(300)]
    model = markov_secrets.train(docs)
    usual = [w for w in usual if len(w) >= model.how.length]
    rows = spark.createDataFrame([(w, True) for w in secret] + [(w, False) for w in usual], "string string, random boolean")
    n = {(r["random"], r["found"]): r["count"] for r in rows.select("random", markov_secrets.is_random(F.col("string"), model).alias("found")).groupBy("random", "found").count().collect()}
    caught, wrong = n.get((True, True), 0), n.get((False, True), 0)
    assert caught >= 0.98 * len(secret), n
    assert wrong <= 0.002 * len(usual), n


def brute_components(texts):
    sets = {}
    for i, t in texts.items():
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set()
    top = {i: i for i in sets}

    def find(a):
        while top[a] != a:
            a = top[a]
        return a

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= 85 * len(x | y):
                p, q = sorted((find(a), find(b)))
                top[q] = p
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_near_duplicates_against_brute_force(spark):
    rnd = np.random.default_rng(3)
    words = [f"w{k}" for k in range(400)]
    texts, chain = {}, list(rnd.choice(words, 120))
    for k in range(30):  # a chain: neighbours are linked, its ends aren't
        texts[k] = " ".join(chain)
        chain[int(rnd.integers(5, 115))] = f"new{k}"
    for k in range(30, 60):
        texts[k] = " ".join(rnd.choice(words, int(rnd.integers(1, 60))))
    texts |= {60: texts[31].upper(), 61: None, 62: "", 63: "a b", 64: "a  B", 65: "a b c"}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minmax_dedup.near_duplicates(df).collect()}
    assert got == brute_components(texts)
    # the same with tiny blocks, so every bucket goes through the block path
    small = minmax_dedup.MinMax(small=1, block=24, part=2)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minmax_dedup.near_duplicates(df, small).collect()} == got


def test_near_duplicates_beyond_the_broadcast(spark, monkeypatch):
    """The same classes where hot sets and buckets are broadcast and the rest is shuffled; rows without id or words."""
    from sixway.llm import shared

    rnd = np.random.default_rng(5)
    base = list(rnd.choice([f"w{k}" for k in range(300)], 80))
    texts = {k: " ".join(base) for k in range(40)} | {40 + k: " ".join(base[:k] + [f"n{k}"] + base[k + 1 :]) for k in range(30)} | {70 + k: " ".join(rnd.choice(base, 30)) for k in range(20)}
    texts |= {90: "", 91: None, 92: texts[75]}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = brute_components(texts)
    odd = spark.createDataFrame([(None, ""), (None, texts[0]), (None, "no one else has this")], "doc_id long, text string")
    usual = shared.attach
    for head in (3, 65_536):
        monkeypatch.setattr(minmax_dedup, "attach", lambda rows, table, keys, size, head=head: usual(rows, table, keys, size, head))
        rows = minmax_dedup.near_duplicates(df.union(odd)).collect()
        assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in rows if r["doc_id"] is not None} == want
        assert sorted((r["n_shingles"], r["component_id"], r["kept"]) for r in rows if r["doc_id"] is None and r["component_id"] is not None) == [(want[0][0], 0, False)]
        assert len(rows) == len(texts) + 3


def test_components_of_paths_and_stars(spark):
    edges = [(k, k + 1) for k in range(40)] + [(100, k) for k in range(101, 140)] + [(200, 201)]
    got = {r["node"]: r["component"] for r in components(spark, spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {k: 0 for k in range(41)} | {k: 100 for k in range(100, 140)} | {200: 200, 201: 200}
    known = components(spark, spark.createDataFrame(edges, "a long, b long"))
    further = [(40, 250), (105, 201), (300, 301), (7, 9)]
    whole = {r["node"]: r["component"] for r in joined_further(spark, known, spark.createDataFrame(further, "a long, b long")).collect()}
    assert whole == {r["node"]: r["component"] for r in components(spark, spark.createDataFrame(edges + further, "a long, b long")).collect()}


def test_viterbi_is_optimal_and_streams():
    import random

    c = streaming_viterbi.codec(queries._tokenizer("piece_bpe_32k.model"))
    v = c.vocab

    def full(s):
        best, back = [0.0] + [None] * len(s), [None] * (len(s) + 1)
        for j in range(1, len(s) + 1):
            for i in range(max(0, j - v.longest), j):
                if best[i] is None:
                    continue
                e = v.entry(s[i:j])
                if e and e[0] >= 0:
                    score, ids = best[i] + e[1], [e[0]]
                elif j == i + 1:
                    score, ids = best[i] + v.unknown, v.byte_ids(s[i])
                else:
                    continue
                if best[j] is None or score > best[j]:
                    best[j], back[j] = score, (i, ids)
        out, j = [], len(s)
        while j:
            j, ids = back[j]
            out = ids + out
        return out

    rnd = random.Random(3)
    for _ in range(150):
        x = "".join(rnd.choice(["a", "the", "  ", " ", "é", "中", "\n", "ing", "9", "😀", "tion"]) for _ in range(rnd.randint(1, 120)))
        ids = np.frombuffer(c.encode(x), "<i4")
        assert ids.tolist() == full((" " + x).replace(" ", "▁")) and c.decode(ids) == x
        s, whole = streaming_viterbi.StreamingViterbi(v), x.replace(" ", "")
        parts = [whole[k : k + 5] for k in range(0, len(whole), 5)]
        assert [i for p in parts for i in s.feed(p)] + s.feed("", boundary=True) == full(whole)
    s = streaming_viterbi.StreamingViterbi(v)
    s.feed("thetion" * 5000)
    assert s.held < 20 * v.longest
    # blanks included and words not cut first: the window commits before the text ends, with the same ids
    x = "▁" + "▁".join(["the", "thing", "internationalisation", "of", "é", "words,"] * 300)
    s = streaming_viterbi.StreamingViterbi(v)
    early = [i for k in range(0, len(x), 7) for i in s.feed(x[k : k + 7])]
    assert len(early) > 1500 and s.held < 6 * v.longest and early + s.feed("", boundary=True) == full(x)


def test_every_word_goes_through_the_window():
    c = streaming_viterbi.Codec(queries._tokenizer("piece_bpe_32k.model"))
    text = "Every new word, once.\nEvery line too; " + "unbroken" * 400
    c.encode(text)
    words = ["Every", "new", "word", "once", "line", "too", "unbroken" * 400]
    assert c.search.fed >= sum(map(len, words)) and c.search.held < 20 * c.vocab.longest
    before = c.search.fed
    assert len(c.encode("new line Every word")) and c.search.fed - before <= len("▁new▁line")  # remembered, but for the first word of a text


def test_private_data_and_disclosing_terms(spark):
    rows = [(k, f"meet zorblax{k % 2} near {'bob@example.com' if k < 8 else 'the station'} about item {k} today", ) for k in range(40)]
    rows = [(i, t if i < 8 else t.replace("zorblax", "friend")) for i, t in rows]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    terms = {r["term"]: r["removed"] for r in disclosure.disclosing_terms(df).collect()}
    assert "zorblax0" in terms and "meet" not in terms and "today" not in terms
    out = {r["doc_id"]: r for r in disclosure.sanitise(df, disclosure.disclosing_terms(df)).collect()}
    assert "bob@" not in out[0]["sanitised"] and "zorblax" not in out[0]["sanitised"] and out[0]["n_email"] == 1
    assert out[20]["spans"] == "" and out[20]["sanitised"] == dict(rows)[20]
    wide = disclosure.Disclosure(broadcast_terms=0)
    again = {r["doc_id"]: r["spans"] for r in disclosure.sanitise(df, disclosure.disclosing_terms(df, wide), wide).collect()}
    assert again == {k: r["spans"] for k, r in out.items()}


def test_disclosing_terms_beyond_ascii(spark):
    secret = ["müller-東京", "ΑΣ.Β", "İstanbul", "naïveté"]
    rows = [(k, f"item {k} of {secret[k % 4]} for k{k % 4}@example.com here") for k in range(40)] + [(k, f"item {k} of friend here") for k in range(40, 80)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    out = []
    for how in (disclosure.Disclosure(least_letters=1), disclosure.Disclosure(least_letters=1, broadcast_terms=0)):
        terms = disclosure.disclosing_terms(df, how)
        assert {"müller", "東京", "ας", "i̇stanbul", "naïveté"} <= {r["term"] for r in terms.collect()}
        out.append({r["doc_id"]: (r["spans"], r["sanitised"]) for r in disclosure.sanitise(df, terms, how).collect()})
    assert out[0] == out[1]
    assert not any(t in out[0][k][1] for k in range(40) for t in ("müller", "東京", "ΑΣ", "İstanbul", "naïveté"))


def test_information_measure_against_brute_force(spark):
    import math
    import random

    rnd = random.Random(6)
    words = [f"w{k}x" for k in range(30)]
    mails = [f"u{k}@host.org" for k in range(4)]
    texts = []
    for k in range(120):
        body = [rnd.choice(words) for _ in range(rnd.randint(3, 30))]
        if k % 3 == 0:
            m = rnd.randrange(4)
            body[rnd.randrange(len(body)) : 0] = [mails[m], f"owner{m}"]
        texts.append(" ".join(body))
    texts += texts[:40] * 3 + [texts[0]] * 500 + [None, ""]
    how = disclosure.Disclosure(remove_from=0.6, generalise_from=0.2)
    different = {t or "" for t in texts}
    entity, term, both = Counter(), Counter(), Counter()
    for t in different:
        toks = [(m.start(), m[0].lower()) for m in re.finditer(r"[^\W_]+", t)]
        term.update({w for _, w in toks})
        near = set()
        for m in re.finditer(r"u\d@host\.org", t):
            inside = [i for i, (at, _) in enumerate(toks) if m.start() <= at < m.end()]
            around = [i for i in range(max(0, inside[0] - how.window), min(len(toks), inside[-1] + 1 + how.window)) if i not in inside]
            near |= {(m[0], toks[i][1]) for i in around if not toks[i][1] in ("host", "org") and len(toks[i][1]) >= 3} | {(m[0], "")}
        entity.update(e for e, w in near if not w)
        both.update((e, w) for e, w in near if w)
    want = {}
    for (e, w), n in both.items():
        if n >= how.support and entity[e] >= how.support:
            share = math.log(n * len(different) / (entity[e] * term[w])) / math.log(len(different) / entity[e])
            want[w] = max(want.get(w, -9.0), share)
    want = {w: s for w, s in want.items() if s >= how.generalise_from}
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    for h in (how, disclosure.Disclosure(remove_from=0.6, generalise_from=0.2, broadcast_terms=3)):
        got = {r["term"]: r["share"] for r in disclosure.disclosing_terms(df, h).collect()}
        assert got.keys() == want.keys() and all(abs(got[w] - want[w]) < 1e-9 for w in want) and any(w.startswith("owner") for w in want)


def test_all_base_kinds_against_plain_patterns():
    import random
    import time

    rnd = random.Random(12)
    plain = {
        "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda x: True),
        "ip": (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda x: all(int(p) <= 255 for p in x.split("."))),
        "card": (r"[0-9]([\x20-]?[0-9])+", lambda x: 13 <= len(re.sub(r"\D", "", x)) <= 19 and disclosure.luhn(re.sub(r"\D", "", x))),
        "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", lambda x: 9 <= len(re.sub(r"\D", "", x)) <= 15),
    }
    pieces = ["1", "12", "255", "256", "007", ".", "..", " ", "-", "+", "+1", "(", ")", "@", "a", "a.b", "4111 1111 1111 1111", "4111111111111111", "10.0.0.1", "é", "٣", "\n"]
    for _ in range(30_000):
        x = "".join(rnd.choice(pieces) for _ in range(rnd.randint(1, 14)))
        want = {k: [m.span() for m in re.finditer(p, x) if ok(m[0])] for k, (p, ok) in plain.items()}
        assert disclosure.base_spans(x) == want, x
    assert disclosure.luhn("4111111111111111") and not disclosure.luhn("4111111111111112") and disclosure.luhn("79927398713")
    assert disclosure.base_spans("0" * 6000 + "1.2.3.4")["ip"] == [(0, 6007)]
    began = time.time()
    for long in ("7" * 400_000 + ".", "1." * 200_000, "+1" + " " * 300_000, "a@" * 100_000, "+" * 200_000, "1-" * 200_000):
        disclosure.base_spans(long)
    assert time.time() - began < 20


def test_base_private_data():
    got = disclosure.base_spans("a.b@c.de x@y +1 (555) 555-0100 4111 1111 1111 1111 10.0.0.256 10.0.0.1 4111111111111112")
    assert len(got["email"]) == 1 and len(got["ip"]) == 1
    assert disclosure.luhn("4111111111111111") and not disclosure.luhn("4111111111111112")
    plain = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
    import random

    rnd = random.Random(2)
    for _ in range(20_000):
        x = "".join(rnd.choice(["a", ".", "@", "@", "-", "_", "b.c", " ", "é", "%"]) for _ in range(rnd.randint(1, 14)))
        assert [m.span() for m in plain.finditer(x)] == disclosure._mails(x)


def test_mixing_runs_until_it_has_converged(spark):
    for a, wanted in ((0.6, 0.59), (0.55, 0.545), (0.55, 0.7)):
        table = spark.createDataFrame([(10 + i, [a, 1 - a, 0.0] if i % 2 else [1 - a, a, 0.0]) for i in range(200)], "n_tokens long, p array<double>")
        fit = soft_mixing.fit_rates(table, {"high": wanted, "low": 1 - wanted})
        rates = soft_mixing.rates(np.array([r["p"] for r in table.collect()]), fit.steps)
        got = sum(x * r["n_tokens"] * r["p"][0] for x, r in zip(rates, table.collect())) / sum(x * r["n_tokens"] for x, r in zip(rates, table.collect()))
        assert abs(got - min(a, wanted)) < 1e-3
        assert fit.reached == (wanted <= a) and fit.totals["toxic"] == 0 and fit.targets["high"] > 0


def test_mixing_reaches_its_targets(spark, sf, docs):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    rows = soft_mixing.document_rates(docs, labels, {"high": 0.7, "low": 0.3}).collect()
    total = sum(r["n_tokens"] for r in rows)
    got = {d: sum(r["rate"] * r["n_tokens"] * r[f"p_{d}"] for r in rows) / total for d in soft_mixing.DOMAINS}
    assert abs(got["high"] - 0.7) < 0.02 and abs(got["low"] - 0.3) < 0.02 and got["toxic"] < 0.02
    assert all(r["rate"] >= 0 for r in rows)


def test_mixing_against_brute_force(spark):
    """Posteriors of a plain model, the fit against a plain solver, and copies row by row."""
    rng = np.random.default_rng(11)
    words = {"high": "abcdef", "low": "ghijkl", "toxic": "mnopqr"}
    rows, labels = [], []
    for i in range(300):
        kind = ("high", "low", "low", "toxic")[i % 4]
        rows.append((i, " ".join(rng.choice(list(words[kind] + "xyz"), int(rng.integers(5, 60))))))
        labels.append((i, int(kind == "high"), int(kind == "toxic")))
    d = spark.createDataFrame(rows, "doc_id long, text string")
    lab = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    wanted = {"high": 0.5, "low": 0.45, "toxic": 0.05}
    got = {r["doc_id"]: r for r in soft_mixing.document_rates(d, lab, wanted).collect()}
    p = np.array([[got[i][f"p_{k}"] for k in soft_mixing.DOMAINS] for i, _ in rows])
    n = np.array([len(t.split()) for _, t in rows], float)
    assert [got[i]["n_tokens"] for i, _ in rows] == n.tolist() and np.allclose(p.sum(axis=1), 1)
    lead = [soft_mixing.DOMAINS[k] for k in p.argmax(axis=1)]
    assert np.mean([a == ("high", "low", "low", "toxic")[i % 4] for i, a in enumerate(lead)]) > 0.95
    # plain projected gradient on the rates themselves, one for each document
    target = np.array([wanted[k] for k in soft_mixing.DOMAINS]) * n.sum()
    present, r = n @ p, np.ones(len(n))
    for _ in range(4000):
        r = np.maximum(0, r - p @ (((n * r) @ p - target) / present))
    total = lambda x: (n * x) @ p / n.sum()
    mine = np.array([got[i]["rate"] for i, _ in rows])
    assert np.abs(total(mine) - total(r)).max() < 1e-3 and np.abs(total(mine) - target / n.sum()).max() < 1e-3 and (mine >= 0).all()
    odd = d.withColumns({"_doc": F.lit(1), "_copies": F.lit("x"), "_one": F.lit(2), "n": F.lit(3), "row": F.lit(4), "rate": F.lit(5)}).union(spark.createDataFrame([(None, "a b c", 1, "x", 2, 3, 4, 5)], "doc_id long, text string, _doc int, _copies string, _one int, n int, row int, rate int"))
    out = soft_mixing.mixed(odd, lab, wanted)
    assert out.columns == odd.columns and {tuple(r)[2:] for r in out.collect()} == {(1, "x", 2, 3, 4, 5)}
    many = Counter(r["doc_id"] for r in out.collect())
    for i, _ in rows:
        assert abs(many[i] - mine[i]) < 1.05
    assert max(Counter(r["doc_id"] for r in soft_mixing.mixed(odd, lab, wanted, most=1).collect()).values()) == 1


def test_edge_cases(spark):
    d, none = edge_docs(spark), empty_docs(spark)
    path = queries._tokenizer("byte_bpe_50k.json")
    n = d.count()
    q = {r["doc_id"]: r for r in quality_bands.quality_bands(d).collect()}
    assert len(q) == n - 1 and q[0]["n_words"] == 0 and q[0]["base_failed"] and not q[6]["kept"]
    assert quality_bands.quality_bands(none).count() == 0
    files = token_frames.write_token_files(d, path, end_id=2, rows_per_file=3)
    back = token_frames.read_token_files(spark, files).collect()
    assert len(back) == n and next(r for r in back if r["doc_id"] == 0)["n_tokens"] == 1
    assert token_frames.read_token_files(spark, token_frames.write_token_files(none, path)).count() == 0
    model = lang.train(d)
    p = {r["doc_id"]: r for r in lang.predict(d, model).collect()}
    assert p[0]["lang_pred"] == p[1]["lang_pred"] == p[2]["lang_pred"] == "und" and p[3]["lang_pred"] == "en"
    assert lang.reject_unknown(d, model).columns == d.columns
    assert lang.predict(d, lang.train(none)).filter("lang_pred <> 'und'").isEmpty() and lang.predict(none, model).isEmpty()
    odd = d.withColumns({"base": F.lit("mine"), "spans": F.lit("keep"), "row": F.lit(1), "markov": F.lit(2), "n_hex": F.lit("x"), "string": F.lit(None)})
    model = markov_secrets.train(none)
    s = {r["doc_id"]: r["n_assign"] for r in markov_secrets.find_secrets(odd, model).select("row.doc_id", "n_assign").collect()}
    assert {tuple(r) for r in markov_secrets.find_secrets(odd, model).select("row.base", "row.spans", "row.markov", "row.n_hex").collect()} == {("mine", "keep", 2, "x")}
    assert s[0] == 0 and s[8] == 1
    m = {r["doc_id"]: r for r in minmax_dedup.near_duplicates(d).collect()}
    assert m[5]["component_id"] == 4 and not m[5]["kept"] and m[0]["kept"] and m[0]["n_shingles"] == 0 and m[2]["kept"]
    assert minmax_dedup.near_duplicates(none).isEmpty()
    v = {r["doc_id"]: r for r in streaming_viterbi.encode_documents(d, queries._tokenizer("piece_bpe_32k.model")).collect()}
    assert v[0]["n_ids"] == 0 and v[6]["round_trip"] and v[7]["round_trip"] and not v[8]["round_trip"]
    t = disclosure.disclosing_terms(d)
    x = {r["doc_id"]: r for r in disclosure.sanitise(d, t).collect()}
    assert x[0]["spans"] == "" and (x[9]["n_email"], x[9]["n_phone"]) == (1, 0)  # the network address runs into the number
    assert disclosure.sanitise(none, disclosure.disclosing_terms(none)).isEmpty()
    labels = spark.createDataFrame([(3, 1, 0), (4, None, 1), (None, 0, 0)], "doc_id long, quality int, toxic int")
    r = {x["doc_id"]: x for x in soft_mixing.document_rates(d, labels, {"high": 1.0}).collect()}
    assert r[0]["n_tokens"] == 0 and len(r) == n - 1
    assert soft_mixing.mixed(none, labels, {"high": 1.0}).columns == none.columns
    assert soft_mixing.document_rates(d, labels.limit(0), {"high": 1.0}).count() == n


def test_repeated_rows_get_equal_results(spark):
    d = edge_docs(spark)
    rows = [r for r in disclosure.sanitise(d, disclosure.disclosing_terms(d)).collect() if r["doc_id"] == 4]
    assert len(rows) == 2 and rows[0] == rows[1]
    assert hashlib.sha256(b"").hexdigest() == spark.range(1).select(F.sha2(F.lit(""), 256)).first()[0]
