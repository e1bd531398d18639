"""The training-data operators against brute force, the libraries themselves and exact round trips, with nulls and odd rows."""

from __future__ import annotations

import base64
import collections
import gzip
import hashlib
import random
import re
import urllib.parse
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from redundancy_lens import _tokenizer_assets
from redundancy_lens.llm import byte_bpe, interleave, line_dedup, near_dups, packing, passages, piece_ids, pii, quality, quality_features, secrets, token_files, words

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def noisy(seed: int, n: int = 60) -> list[str | None]:
    """Texts with shared passages, copies, near copies, odd blanks, emptiness and one long text."""
    r = random.Random(seed)
    vocab = [r.choice(["ab", "Cé", "漢", "x-1", "don't", "Hello,", "zz", "a b"]) + str(i % 97) for i in range(400)]
    passage = [r.choice(vocab) for _ in range(33)]
    line = "This licence line is shared by very many of the documents here."
    out: list[str | None] = [None, "", " \n\t", "one", "a b c"]
    for i in range(n):
        w = [r.choice(vocab) for _ in range(r.randint(1, 90))]
        if i % 3 == 0:
            at = r.randint(0, len(w))
            w[at:at] = passage[r.randint(0, 8) :]
        text = "".join(x + r.choice([" ", " ", "  ", "\n", "\t"]) for x in w)
        if i % 2:
            text += "\n" + r.choice([line, line.upper(), f"  {line}\r"]) + "\n" + line
        out.append(text)
    copies = [out[9], out[9], out[12].replace("zz", "yy", 1), out[20] + " tail", "w " * 3000]
    return out + copies


@pytest.fixture(scope="module")
def texts():
    return noisy(5)


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(i * 3 % 211, t, "en" if i % 2 else None, f"s{i % 3}", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(5)


@pytest.fixture(scope="module")
def odd(spark):
    """Null ids, repeated rows, clashing names."""
    t = "same words again and again here " * 8
    rows = [(None, t, 1), (7, t, 2), (7, t, 2), (None, None, None), (9, "", 3)]
    return spark.createDataFrame(rows, "doc_id long, text string, node long").withColumnRenamed("node", "_pos")


def by_id(rows):
    return {r["id"]: r for r in rows.collect()}


def test_word_tables_and_ngrams():
    arr = pa.array(["a b", None, "b  a", "aa", "x" * (words.SLICE + 5) + " y"])
    parts = list(words.slices(arr, 4))
    assert [s.rows for s in parts] == [1, 2, 1, 1] or sum(s.rows for s in parts) == 5
    h = {}
    for s in parts:
        for a, b, x in zip(s.starts, s.ends, s.hashes(), strict=True):
            h.setdefault(bytes(s.data[a:b]), set()).add(int(x))
    assert all(len(v) == 1 for v in h.values()) and len({next(iter(v)) for v in h.values()}) == len(h)
    v = words.seeded(40, 3)
    g = words.ngram(v, 20)
    assert len(g) == 21 and words.ngram(v[5:], 20)[0] == g[5] and len(words.ngram(v, 41)) == 0


def brute_passages(rows, size=20):
    seen, out = set(), {}
    for i, t in sorted((i, t or "") for i, t in rows):
        w = WORD.findall(t)
        gone = set()
        for a in range(len(w) - size + 1):
            k = tuple(w[a : a + size])
            gone.update(range(a, a + size) if k in seen else ())
            seen.add(k)
        out[i] = (len(w), len(gone), " ".join(x for j, x in enumerate(w) if j not in gone))
    return out


@pytest.mark.parametrize("sizes", [((4 << 20, 16 << 20), 16 << 20), ((600, 600), 900)])
def test_passages(docs, sizes, monkeypatch):
    monkeypatch.setattr(passages, "BLOCK_CHARS", sizes[0])
    monkeypatch.setattr(passages, "SHARD_CHARS", sizes[1])
    want = brute_passages([(r["doc_id"], r["text"]) for r in docs.collect()])
    got = {r["id"]: (r["n_words"], r["n_removed"], r["kept"]) for r in passages.remove_passages(docs).collect()}
    assert got == want and any(v[1] for v in want.values())


def test_passages_of_odd_rows(odd, spark):
    got = sorted((r["id"] is None, r["n_words"], r["n_removed"]) for r in passages.remove_passages(odd).collect())
    # the text has a period of six words: its first occurrence keeps one period
    assert got == [(False, 0, 0), (False, 48, 48), (False, 48, 48), (True, 0, 0), (True, 48, 42)]
    assert passages.remove_passages(odd.limit(0)).count() == 0


def brute_lines(rows):
    key = lambda x: x.strip(" \t\n\x0b\f\r").translate(LOWER)
    holders = collections.defaultdict(list)
    for i, t in rows:
        for k in {key(x) for x in (t or "").split("\n")}:
            if len(k) >= 40:
                holders[k].append(i)
    owner = {k: max(v) for k, v in holders.items() if len(v) >= 5}
    out = {}
    for i, t in rows:
        x = (t or "").split("\n")
        kept = [y for y in x if key(y) not in owner or owner[key(y)] == i]
        out[i] = (len(x), len(x) - len(kept), "\n".join(kept))
    return out


@pytest.mark.parametrize("broadcast", [0, 1000])
def test_lines(docs, broadcast):
    want = brute_lines([(r["doc_id"], r["text"]) for r in docs.collect()])
    got = {r["row"]["doc_id"]: (r["n_lines"], r["n_dropped"], r["kept"]) for r in line_dedup.dedup_lines(docs, broadcast_keys=broadcast).collect()}
    assert got == want and any(v[1] for v in want.values())


def test_lines_of_odd_rows(odd):
    got = line_dedup.dedup_lines(odd).collect()
    assert len(got) == 5 and sum(r["row"]["doc_id"] == 7 for r in got) == 2 and line_dedup.dedup_lines(odd.limit(0)).count() == 0


def test_native_plan(docs):
    plan = line_dedup.dedup_lines(docs)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|MapInArrow", plan)


def brute_components(rows):
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").translate(LOWER))
        sets[i] = {tuple(w[a : a + 5]) for a in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            shared = len(sets[a] & sets[b]) if a < b else 0
            if shared and 100 * shared >= 75 * (len(sets[a]) + len(sets[b]) - shared):
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    return {i: (len(s), find(i), find(i) == i) for i, s in sets.items()}


@pytest.mark.parametrize(("small", "levels"), [(24, 6), (3, 2)])
def test_near_duplicates(spark, small, levels):
    r = random.Random(8)
    base = [f"w{r.randint(0, 500)}" for _ in range(80)]
    shared = [f"p{i}" for i in range(40)]
    rows = []
    for i in range(90):
        w = list(base) if i < 40 else shared + [f"q{r.randint(0, 900)}" for _ in range(r.randint(5, 60))] if i < 70 else [f"z{r.randint(0, 900)}" for _ in range(r.randint(0, 30))]
        if i < 40:
            for _ in range(r.randint(0, 2)):
                w[r.randrange(80)] = f"n{r.randint(0, 99)}"
        rows.append((i, " ".join(w)))
    rows += [(100, None), (101, ""), (102, "A b"), (103, "a B")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {x["id"]: (x["n_shingles"], x["component"], x["kept"]) for x in near_dups.near_duplicates(df, small_node=small, levels=levels).collect()}
    assert got == brute_components(rows)


def test_near_duplicates_of_odd_rows(odd):
    got = near_dups.near_duplicates(odd).collect()
    assert len(got) == 5 and {r["component"] for r in got if r["n_shingles"]} == {7} and sum(r["kept"] for r in got if r["n_shingles"]) == 2
    assert near_dups.near_duplicates(odd.limit(0)).count() == 0 and near_dups.one_of_each(odd).count() == 4


def test_byte_bpe_equals_the_library(docs, texts):
    import tiktoken

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    ranks = byte_bpe.load_ranks(path)
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = by_id(byte_bpe.encode_documents(docs, path, _tokenizer_assets.PATTERN))
    for r in docs.collect():
        ids = library.encode_ordinary(r["text"] or "")
        assert np.frombuffer(got[r["doc_id"]]["ids"], "<u4").tolist() == ids and bytes(got[r["doc_id"]]["decoded"]) == (r["text"] or "").encode()
    own, rng = byte_bpe.loaded(path, _tokenizer_assets.PATTERN), random.Random(1)
    for _ in range(2000):
        x = "".join(rng.choice(["a", "the", "é", "漢", " ", "\n", "\x1c", "\x85", "'s", "12", "==", "😀"]) for _ in range(rng.randint(0, 25)))
        assert own.encode(x) == library.encode_ordinary(x)
    assert own.encode("ab" * 5000) == library.encode_ordinary("ab" * 5000)


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_piece_ids_equal_the_library(name, texts):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path(name))
    library.encode_special_tokens = True
    own, rng = piece_ids.loaded(_tokenizer_assets.path(name)), random.Random(2)
    odd = ["".join(rng.choice(["a", "B", "É", "ß", " ", "  ", "\n", "\x1c", "\x85", " ", "　", "", "'S", "漢", "Σ", "İ", "9", "<|endoftext|>"]) for _ in range(rng.randint(0, 25))) for _ in range(3000)]
    every = [t or "" for t in texts] + odd
    want = [x.ids for x in library.encode_batch_fast(every, add_special_tokens=False)]
    assert [np.frombuffer(x, own.dtype).tolist() for x in own.encode_many(every)] == want


def test_token_files(spark, docs):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own = piece_ids.loaded(path)
    at = 0
    got = by_id(token_files.tokens_on_disk(spark, docs, path, 2))
    for r in sorted(docs.collect(), key=lambda r: r["doc_id"]):
        ids = [*np.frombuffer(own.encode_many([r["text"] or ""])[0], own.dtype).tolist(), 2]
        x = got[r["doc_id"]]
        assert (x["start"], x["n_tokens"], np.frombuffer(x["ids"], "<u4").tolist()) == (at, len(ids), ids)
        at += len(ids)


def test_token_files_of_odd_rows(spark, odd):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    rows = token_files.tokens_on_disk(spark, odd, path, 2).collect()
    assert sorted((r["start"], r["id"]) for r in rows if r["id"] is not None)[0][0] == min(r["start"] for r in rows if r["id"] == 7) and len(rows) == 5
    assert token_files.tokens_on_disk(spark, odd.limit(0), path, 2).count() == 0


def test_packing(docs, odd):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    own = piece_ids.loaded(path)
    pieces = packing.pack_documents(docs, path, 2, capacity=64).collect()
    fills, of = collections.defaultdict(list), collections.defaultdict(list)
    for p in pieces:
        fills[p["sequence_id"]].append((p["offset"], p["length"]))
        of[p["id"]].append((p["start"], np.frombuffer(p["ids"], "<u4").tolist(), p["doc_tokens"]))
    for r in docs.collect():
        ids = [*np.frombuffer(own.encode_many([r["text"] or ""])[0], own.dtype).tolist(), 2]
        joined = [x for _, part, _ in sorted(of[r["doc_id"]]) for x in part]
        assert joined == ids and {n for *_, n in of[r["doc_id"]]} == {len(ids)}
    for parts in fills.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 64 and (at == 64 or at & (at - 1) == 0)
    assert packing.pack_documents(odd, path, 2).count() >= 5 and packing.pack_documents(odd.limit(0), path, 2).count() == 0


def test_sum_of_squares_choice():
    p = packing.LevelPacker(10)
    for i, n in enumerate([6, 6, 6]):
        p.add(i, np.arange(n))
    assert p.count[6] == 3 and p.level_for(4) == 6
    p.add(3, np.arange(4))
    assert p.count[6] == 2 and len(p.done) == 2


EMAIL, IP = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")


def test_personal_patterns_and_field(spark):
    rng = random.Random(2)
    bits = ["a", "b.c", "@", "1", "255", "256", ".", "1.2.3.4", "+", "-", " ", "4111 1111 1111 1111", "+44 20 7946 0958", "x@y.z", "é"]
    for _ in range(4000):
        x = "".join(rng.choice(bits) for _ in range(rng.randint(0, 25)))
        want = [("email", *m.span()) for m in EMAIL.finditer(x)] + [("ip", *m.span()) for m in IP.finditer(x) if all(int(p) <= 255 for p in m[0].split("."))]
        want += [("card", *m.span()) for m in pii.CARD.finditer(x) if 12 <= sum(c.isdigit() for c in m[0]) <= 19 and pii.luhn("".join(c for c in m[0] if c.isdigit()))]
        want += [("phone", *m.span()) for m in pii.PHONE.finditer(x) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
        assert sorted(pii.base_spans(x)) == sorted(want)
    text = "tel +44 20 7946 0958 " + "filler " * 40 + "again 44-20-7946-0958 end"
    model = pii.fit([f"tel +44 20 7946 09{i:02d} mail jo{i}@x.org card 4111 1111 1111 1111 ip 10.0.0.{i}" for i in range(20)] + ["nothing 123456789 here"])
    base, full = model.scan(text)
    assert base == [("phone", 4, 20)] and ("phone", text.index("44-20"), text.index(" end")) in full
    assert model.scan("order 44-20-7946-0958 only") == ([], [])
    df = spark.createDataFrame([(1, text), (2, None), (None, ""), (1, text)], "doc_id long, text string")
    out = pii.scan_personal(df).collect()
    assert len(out) == 4 and sorted(r["n_phone"] for r in out) == [0, 0, 1, 1] and pii.scan_personal(df.limit(0)).count() == 0


def test_secrets(spark):
    secret = "password=hunter2hunter2"
    wrapped = [
        base64.b64encode(secret.encode()).decode(), base64.b64encode(gzip.compress(secret.encode())).decode(), urllib.parse.quote(secret, safe="").replace("p", "%70"),
        base64.b64encode(("xx " + base64.b64encode(secret.encode()).decode() + " yy").encode()).decode(), "".join(f"\\u{ord(c):04x}" for c in secret), base64.b64encode(zlib.compress(secret.encode())).decode(),
    ]
    for w in wrapped:
        text = f"vor é {w} nach"
        base, full = secrets.scan(text)
        assert not base and len(full) == 1 and full[0][0] == "assign" and text.index(w) <= full[0][1] < full[0][2] <= text.index(w) + len(w)
    rng = random.Random(3)
    for _ in range(3000):
        x = "".join(rng.choice(["a0" * 6, "token", "=", "PASSWORD:", '"', " ", "AKIA", "ABCDEFGH12345678", "deadbeef" * 3, "g", "api_key", "apikey: 123456"]) for _ in range(rng.randint(0, 12)))
        want = [("assign", *m.span()) for m in secrets.ASSIGN.finditer(x) if len(m[2]) >= 6] + [("access", *m.span()) for m in secrets.ACCESS.finditer(x) if len(m[0]) >= 20]
        want += [("hex", *m.span()) for m in re.finditer("[0-9a-f]+", x) if len(m[0]) >= 24]
        assert sorted(secrets.base_spans(x)) == sorted(want)
    df = spark.createDataFrame([(1, f"x {secret} y", 5), (2, None, 6), (3, "clean words only", 7)], "doc_id long, text string, extra long")
    assert [r["text"] for r in secrets.redact(df).orderBy("doc_id").collect()] == ["x [SECRET] y", None, "clean words only"]
    assert secrets.inflate(zlib.compress(b"a" * 5000), 1000) is None
    assert secrets.scan_secrets(df.limit(0)).count() == 0


def brute_counts(t):
    w = WORD.findall(t)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    five = collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    covered = {j for i in range(len(w) - 4) if five[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)}
    return (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines), len(lines) - len(set(lines)), len(covered))


def test_quality_counts_and_verdict(spark, texts, docs):
    every = [*texts, "# % & x\n# % & x\n", "the the the the the the the the"]
    got = list(zip(*(c.to_pylist() for c in quality_features.count_column(pa.array(every))), strict=True))
    assert got == [brute_counts(t or "") for t in every]
    good = [(i, "plain words of a clean document number " + " ".join(f"n{i}x{j}" for j in range(30)), "en", f"s{i % 2}") for i in range(200)]
    junk = [(900 + i, " ".join(f"j{i}{j}%%%" for j in range(30)), "en", "s0") for i in range(5)] + [(990, None, None, None), (991, "short", "en", "new")]
    df = spark.createDataFrame(good + junk, "doc_id long, text string, lang string, source string")
    out = by_id(quality.judge_documents(df))
    assert all(out[i]["kept"] for i in range(200)) and not any(out[900 + i]["kept"] for i in range(5)) and out[990]["base_failed"] and not out[991]["kept"]
    kept = quality.keep_good(df)
    assert kept.columns == df.columns and {r["doc_id"] for r in kept.collect()} == set(range(200))
    counted = quality.counted_rows(df, ["doc_id", "lang", "source"])
    salted = quality.judged(counted, quality.limits(counted), broadcast_groups=0)
    assert {r["doc_id"]: r["kept"] for r in salted.collect()} == {i: r["kept"] for i, r in out.items()}
    assert quality.judge_documents(df.limit(0)).count() == 0 and quality.judge_documents(docs).count() == docs.count()


def test_media(spark, docs, odd):
    got = by_id(interleave.documents_as_media(docs))
    for r in docs.collect():
        text = (r["text"] or "").encode()
        payload = text + b"\xff" * (-len(text) % 576 or (0 if text else 576))
        x = got[r["doc_id"]]
        assert (x["n_bytes"], x["payload_bytes"], x["payload_sha256"], x["tail_crc32"]) == (len(text), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert x["media_sha256"] == hashlib.sha256(interleave.to_image(payload)).hexdigest() and x["caption"] == r["source"] and x["pos"] == 1
    with pytest.raises(ValueError, match="damaged"):
        image = bytearray(interleave.to_image(b"a" * 576))
        image[20] ^= 1
        interleave.from_image(bytes(image))
    wide = odd.withColumn("source", F.lit(None).cast("string"))
    assert interleave.documents_as_media(wide).count() == 5 and interleave.documents_as_media(wide.limit(0)).count() == 0


def test_interleaved_pages(spark):
    html = '<h1>T</h1><p>one<br>two <img src="digest:aa" alt="alt"></p><script>x</script><figure><img src="digest:bb"><figcaption>cap &amp; more</figcaption></figure><p>end'
    pages = spark.createDataFrame([(1, html), (2, None), (3, "<img src='digest:zz'>")], "page_id long, html string")
    media = spark.createDataFrame([("aa", 1), ("bb", 2)], "digest string, n long")
    got = sorted((r["id"], r["pos"], r["kind"], r["text"] or r["digest"], r["caption"], r["n"]) for r in interleave.resolve(interleave.sequences(pages, "page_id"), media).collect())
    assert got == [(1, 0, "text", "T", None, None), (1, 1, "text", "one", None, None), (1, 2, "text", "two", None, None), (1, 3, "media", "aa", "alt", 1), (1, 4, "media", "bb", "cap & more", 2), (1, 5, "text", "end", None, None), (3, 0, "media", "zz", None, None)] 


def test_pipeline_stages(spark, docs):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "line dedup", "near dedup", "secret scan", "packing"]
    rows = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = rows
        rows = stage(spark, rows, "")
        assert rows.columns == docs.columns
        if name == "line dedup":
            want = brute_lines([(r["doc_id"], r["text"]) for r in before.collect()])
            assert {r["doc_id"]: (r["text"], r["n_chars"]) for r in rows.collect()} == {i: (v[2], len(v[2])) for i, v in want.items()}
        if name == "near dedup":
            kept = {i for i, v in brute_components([(r["doc_id"], r["text"]) for r in before.collect()]).items() if v[2]}
            assert {r["doc_id"] for r in rows.collect()} == kept
    assert corpus_pipeline.STAGES[-1][1](spark, rows, "").select("doc_id").distinct().count() == rows.count()


@pytest.mark.parametrize("text, covered", [
    ('{\\u0022password\\u0022: \\u0022hunter22xyz\\u0022}', 'password\\u0022: \\u0022hunter22xyz'), ("api_key%3A abcdef123456", "api_key%3A abcdef123456"), ("password\\u003d hunter22", "password\\u003d hunter22"),
    ("token%22 : %22abcdef99", "token%22 : %22abcdef99"), ("é %70assword \\u003d hunter22", "%70assword \\u003d hunter22"), ("token: %70assword%3Dhunter22", "%70assword%3Dhunter22"),
])
def test_secrets_whose_decoded_form_holds_blanks(text, covered):
    at = text.index(covered)
    assert ("assign", at, at + len(covered)) in secrets.scan(text)[1]


def _coded(text, pack=lambda x: x):
    return base64.b64encode(pack(text.encode())).decode()


def test_secrets_in_layers_of_any_form():
    secret, rng = "password=hunter2hunter2", random.Random(4)
    noise = " ".join(f"{rng.getrandbits(64):x}"[:9] for _ in range(60))
    cases = [_coded(f"{mark} {secret} é", pack) for mark in (" ", "　", "‍", "­", "﻿", "\x0c", "\x00") for pack in (lambda x: x, gzip.compress)]
    cases += [base64.b64encode(b"\xff\xfe " + secret.encode()).decode(), base64.b64encode(gzip.compress(noise.encode() + b" " + secret.encode())[:-9]).decode()]
    cases += [head + _coded(f"xx {secret} yy", pack) for head in ("https://h.example/x/", "key-", "key_", "ab", "abc") for pack in (lambda x: x, gzip.compress, zlib.compress)]
    for end in ("\n", "\r\n"):
        for wide in (64, 76):
            for code in (_coded(noise[:41] + secret + noise), _coded(f"{noise} {secret}", gzip.compress), _coded(f"{noise} {secret}", zlib.compress)):
                cases.append(end.join(code[i : i + wide] for i in range(0, len(code), wide)))
    for code in cases:
        text = f"vor é {code} nach"
        full = [s for s in secrets.scan(text)[1] if s[0] == "assign"]
        assert len(full) == 1 and text.index(code) <= full[0][1] < full[0][2] <= text.index(code) + len(code), code


def test_secrets_in_a_layer_larger_than_a_window():
    secret = "password=hunter2hunter2"
    for at in (1 << 20) - 5, 3 << 20, (5 << 20) - 30:
        large = ("a, " * (2 << 20))[:at] + f" {secret} " + "b, " * 200_000
        code = _coded(large, gzip.compress)
        assert {s for s in secrets.scan(f"x {code} y", 1 << 20)[1] if s[0] == "assign"} == {("assign", 2, 2 + len(code))}
    inner = _coded(f"{secret} " + " ".join(str(i * i) for i in range(9000)), gzip.compress)
    code = _coded("a, " * 349_000 + inner + " b," * 200_000, gzip.compress)
    assert {s for s in secrets.scan(f"x {code} y", 1 << 20)[1] if s[0] == "assign"} == {("assign", 2, 2 + len(code))}


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_piece_ids_equal_the_untouched_library(spark, name, texts):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path(name)
    library = Tokenizer.from_file(path)
    own, rng = piece_ids.loaded(path, added=True), random.Random(6)
    odd = ["".join(rng.choice(["a", "É", "ß", " ", "  ", "\n", "　", "'S", "漢", "9", "<|", "|>", "<|endoftext|>", "<|startoftext|>", "<|ENDOFTEXT|>", "endoftext"]) for _ in range(rng.randint(0, 12))) for _ in range(2000)]
    every = [t or "" for t in texts] + odd
    want = [x.ids for x in library.encode_batch_fast(every, add_special_tokens=False)]
    assert [np.frombuffer(x, own.dtype).tolist() for x in own.encode_many(every)] == want
    rows = [(1, "a <|endoftext|> b"), (2, "<|startoftext|>x"), (3, None), (4, "plain")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = {i: [*library.encode(t or "", add_special_tokens=False).ids, 2] for i, t in rows}
    got = by_id(token_files.tokens_on_disk(spark, docs, path, 2))
    assert {i: np.frombuffer(got[i]["ids"], "<u4").tolist() for i in want} == want
    packed = collections.defaultdict(list)
    for p in sorted(packing.pack_documents(docs, path, 2).collect(), key=lambda p: p["start"]):
        packed[p["id"]] += np.frombuffer(p["ids"], "<u4").tolist()
    assert packed == want


def test_a_lone_candidate_is_treated_alike_in_all_documents():
    sure = np.zeros((pii.N_FEATURES, len(pii.LABELS)))
    sure[0, pii.LABELS.index("phone")] = 5.0
    model, lone = pii.Field(sure, (0.0, 3.0, 3.0)), "phone 030-12345678"
    for other in ("", " filler" * 30 + " mail jo@x.org", " host 10.0.0.1"):
        base, full = model.scan(lone + other)
        assert full == base and not any(x[0] == "phone" for x in base)
    assert ("phone", 6, 18) in model.scan(lone + " filler" * 30 + " or +49 030 12345678")[1]


def thue_morse(levels: int) -> tuple[str, str]:
    """A word of two letters and its complement: equal under any polynomial hash modulo a power of two."""
    bits = [0]
    for _ in range(levels):
        bits += [1 - b for b in bits]
    return "".join("ab"[b] for b in bits), "".join("ba"[b] for b in bits)


@pytest.mark.parametrize("levels", [3, 4, 6, 7, 8, 11])
def test_words_of_opposite_structure_differ(levels):
    x, y = thue_morse(levels)
    s = next(words.slices(pa.array([f"{x} {y} {x}"])))
    for stream in (0, 1):
        h = s.hashes(stream)
        assert h[0] == h[2] != h[1]
    assert len(set(s.hashes(0)) & set(s.hashes(1))) == 0


def test_operators_tell_words_of_opposite_structure_apart(spark):
    x, y = thue_morse(11)
    rows = [(1, f"{x} b c d e f"), (2, f"{y} b c d e f"), (3, f"{x} b c d e f")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["id"]: r["component"] for r in near_dups.near_duplicates(df).collect()} == {i: v[1] for i, v in brute_components(rows).items()} == {1: 1, 2: 2, 3: 1}
    filler = " ".join(f"w{i}" for i in range(19))
    rows = [(1, f"{x} {filler}"), (2, f"{y} {filler}"), (3, f"{x} {filler}")]
    got = {r["id"]: r["n_removed"] for r in passages.remove_passages(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: 0, 2: 0, 3: 20}
    text = f"{x} a b c d\n{y} a b c d"
    assert [c[0].as_py() for c in quality_features.count_column(pa.array([text]))] == list(brute_counts(text))


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_pieces_of_opposite_structure(name):
    from tokenizers import Tokenizer

    library, own = Tokenizer.from_file(_tokenizer_assets.path(name)), piece_ids.PieceEncoder(_tokenizer_assets.path(name), added=True)
    texts = [t for n in (3, 6, 10, 11) for t in thue_morse(n)]
    texts += [" ".join(texts), " ".join(reversed(texts))]
    assert [np.frombuffer(x, own.dtype).tolist() for x in own.encode_many(texts)] == [library.encode(t, add_special_tokens=False).ids for t in texts]


def test_ranges_of_one_kind_have_equal_bytes(monkeypatch):
    rng = random.Random(9)
    names = ["".join(rng.choice("abé漢") for _ in range(rng.randint(1, 60))) for _ in range(50)]
    said = [rng.choice(names) for _ in range(600)]
    s = next(words.slices(pa.array([" ".join(said)])))
    for broken in (False, True):
        if broken:  # hashes that collide: the bytes decide
            monkeypatch.setattr(words, "hash_ranges", lambda data, starts, ends, stream=0: (ends - starts).astype(np.uint64))
        first, kind = words.distinct(s.data, s.starts, s.ends)
        assert len(first) == len(set(said)) and all((a == b) == (x == y) for a, x in zip(said, kind, strict=True) for b, y in zip(said[:40], kind[:40], strict=True))


def test_numbered_shingles_are_the_shingles():
    rng = random.Random(10)
    for size in (6, 60, 9000):
        vocab = [f"v{i}" for i in range(size)]
        texts = [" ".join(rng.choice(vocab) for _ in range(rng.randint(0, 400))) for _ in range(60)] + ["", "a b", "a B", "a b c", None]
        sets = near_dups.numbered_sets(pa.array(texts))
        want = [[tuple(w[i : i + 5]) for i in range(len(w) - 4)] if len(w) > 4 else [tuple(w)] * bool(w) for w in (WORD.findall((t or "").translate(LOWER)) for t in texts)]
        assert [len(x) for x in sets] == [len(set(x)) for x in want]
        for i in range(0, 64, 3):
            assert len(np.intersect1d(sets[i], sets[i + 1])) == len(set(want[i]) & set(want[i + 1]))


def test_line_hashes_are_independent(spark):
    """Were the second hash a function of the first, equal first hashes with another seed would follow."""
    got = line_dedup.line_table(spark.createDataFrame([(1, "x" * 50)], "doc_id long, text string"), "doc_id", "text", 40).first()
    key = F.lit("x" * 50)
    chained = spark.range(1).select(F.xxhash64(key, F.lit(1), F.lit(50)).alias("a"), F.xxhash64(F.lit(1), key).alias("b")).first()
    assert got["_h2"] == chained["b"] != chained["a"]


def test_near_duplicates_with_clashing_names(spark):
    rows = [(1, "a b c d e f", 1, 2), (2, "a b c d e f", 3, 4), (3, "x", 5, 6)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _id long, _tie long")
    assert {r["doc_id"]: (r["_id"], r["_tie"]) for r in near_dups.one_of_each(df).collect()} == {1: (1, 2), 3: (5, 6)}
    clash = df.withColumnRenamed("_id", "n_words").withColumnRenamed("_tie", "_text").withColumn("lang", F.lit("x")).withColumn("source", F.lit("y"))
    assert quality.keep_good(clash).columns == clash.columns


def test_secrets_in_nested_streams_and_long_escapes():
    import bz2
    import lzma
    import time

    import zstandard

    secret = b"password=hunter2hunter2"
    packs = {"gz": gzip.compress, "bz2": bz2.compress, "xz": lzma.compress, "zstd": zstandard.compress, "zlib": zlib.compress}
    cases = [f(g(secret)) for f in packs.values() for g in packs.values()]
    cases += [gzip.compress(b"first member") + gzip.compress(b"second " + secret), b"head\xff\x00" + gzip.compress(secret), gzip.compress(b"\x00\xff" + secret), b"\x00 " + secret]
    for raw in cases:
        code = base64.b64encode(raw).decode()
        text = f"vor é {code} nach"
        full = [s for s in secrets.scan(text)[1] if s[0] == "assign"]
        assert full and all(text.index(code) <= a < b <= text.index(code) + len(code) for _, a, b in full)
    for head, tail in (("%" + "25" * 50_000, "70assword=hunter22"), ("\\" + "u005c" * 20_000, "u0070assword=hunter22"), ("\\" + "x5c" * 20_000, "x70assword=hunter22")):
        began = time.process_time()
        assert ("assign", 0, len(head + tail)) in secrets.scan(head + tail)[1] and time.process_time() - began < 1


@pytest.mark.parametrize("pattern", [r"(\p{L})+|\s+|\p{N}{1,3}|[^\s\p{L}\p{N}]", r"[^\s]+|\s", r"\p{Lu}?\p{Ll}+|."])
def test_byte_bpe_with_another_pattern(texts, pattern):
    import tiktoken

    ranks = byte_bpe.load_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    library, own = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), byte_bpe.ByteBpe(ranks, pattern)
    for t in [t or "" for t in texts][:40] + ["a  b\n\nc 1234 Été"]:
        assert own.encode(t) == library.encode_ordinary(t)


def test_byte_bpe_of_odd_rows(spark, odd):
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    rows = byte_bpe.encode_documents(odd, path, _tokenizer_assets.PATTERN).collect()
    assert len(rows) == 5 and sum(r["id"] is None for r in rows) == 2 and byte_bpe.encode_documents(odd.limit(0), path, _tokenizer_assets.PATTERN).count() == 0
    assert {bytes(r["decoded"]) for r in rows} == {b"", ("same words again and again here " * 8).encode()}


def test_hits_of_the_automaton_decide(docs, monkeypatch):
    want = {r["id"]: r["n_removed"] for r in passages.remove_passages(docs).collect()}
    assert any(want.values())
    table = pa.table({"id": pa.array([1, 2], pa.int64()), "tie": pa.array([1, 2], pa.int64()), "text": ["a b c d e f g h i", "x a b c d e f g h"]})
    block = passages.Block(table, 9, 8)
    phrase = block.short[:8].reshape(1, 8)
    assert block.located(phrase).nonzero()[0].tolist() == [0, 10] and not block.located(phrase[:0]).any()

    class Deaf:
        def add_word(self, word):
            pass

        def make_automaton(self):
            pass

        def iter(self, text):
            return iter(())

    monkeypatch.setattr(passages.ahocorasick, "Automaton", lambda kind: Deaf())
    assert not block.located(phrase).any()


def test_captions_are_kept_as_they_are(spark):
    rows = [(1, "x", "a <b> & \"c\" &amp; 'd'"), (2, "y", None), (3, None, "")]
    got = by_id(interleave.documents_as_media(spark.createDataFrame(rows, "doc_id long, text string, source string")))
    assert got[1]["caption"] == rows[0][2] and not got[2]["caption"] and got[3]["n_bytes"] == 0


def test_real_pages_are_parsed_resolved_and_aligned(spark):
    """The given pages: text in order, every reference in its place, stored media found by digest."""
    from redundancy_lens.sources.tables import load

    pages = load(spark, "/root/testdata/sf0.001", "pages").limit(50)
    got = interleave.sequences(pages, "page_id").collect()
    assert len(got) == 50
    for r in got:
        assert [x["pos"] for x in r["sequence"]] == list(range(len(r["sequence"]))) and all((x["text"] is None) == (x["kind"] == "media") for x in r["sequence"])


def test_field_weights_are_fitted_together_and_find_planted_spellings():
    """Documents that name a phone, card or address twice, the second time in another spelling: the share that the field adds."""
    rng = random.Random(21)

    def card():
        head = "".join(rng.choice("0123456789") for _ in range(15))
        return next(head + d for d in "0123456789" if pii.luhn(head + d))

    def document(i):
        n = "".join(rng.choice("0123456789") for _ in range(8))
        c, filler = card(), " ".join(rng.choice(["lorem", "ipsum", "dolor", "sit"]) for _ in range(rng.randint(5, 60)))
        plants = [(f"+49 30 {n[:4]} {n[4:]}", f"49-30-{n[:4]}-{n[4:]}"), (c, f"1234567890123456 {c}"), (f"jo{n}@mail.example.org", f"jo{n}@mail"), (f"10.1.{i % 200}.7", "order 123456789")]
        first, second = plants[i % 4]
        return f"contact {first} {filler} again {second} end", (second.split()[-1] if i % 4 < 3 else None)

    made = [document(i) for i in range(400)]
    model = pii.fit([t for t, _ in made[:200]])
    assert model.share[1] > model.share[0] and all(np.isfinite(model.share)) and model.share != pii.PRIOR_SHARE
    found = {0: 0, 1: 0, 2: 0}
    for i, (text, second) in enumerate(made[200:]):
        base, full = model.scan(text)
        assert set(base) <= set(full)
        new = {text[a:b] for _, a, b in set(full) - set(base)}
        if second is None:
            assert not new
        else:
            found[i % 4] += second in new
    assert all(n >= 40 for n in found.values()), found  # a tenth of the phone spellings pass as cards


def test_field_sample_is_small_whatever_the_input(spark):
    df = spark.range(30_000).selectExpr("id AS doc_id", "concat('call +49 30 1234 ', id) AS text")
    a, b = pii.fit_on(df, sample_docs=50), pii.fit_on(df.repartition(7), sample_docs=50)
    assert a.share == b.share and (a.unary == b.unary).all()
    assert pii.fit_on(df.limit(0)).share == pii.PRIOR_SHARE


@pytest.mark.parametrize(("small", "levels", "tile_node", "tile"), [(24, 6, 8192, 2048), (3, 6, 8192, 7), (3, 4, 20, 11), (2, 1, 5, 2048)])
def test_near_duplicates_of_a_loose_family(spark, small, levels, tile_node, tile, monkeypatch):
    """Copies that were changed more and more, so that a group holds one large component, smaller ones and strays."""
    monkeypatch.setattr(near_dups, "TILE", tile)
    r = random.Random(31)
    base = [f"w{i}" for i in range(150)]
    rows = []
    for i in range(140):
        w = list(base)
        for _ in range(r.choice([0, 1, 2, 3, 4, 5, 8, 14])):
            w[r.randrange(150)] = f"n{r.randint(0, 999)}"
        rows.append((i, " ".join(w)))
    rows += [(200 + i, f"{rows[i][1]} tail {i}") for i in range(0, 140, 9)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {x["id"]: (x["n_shingles"], x["component"], x["kept"]) for x in near_dups.near_duplicates(df, small_node=small, levels=levels, tile_node=tile_node).collect()}
    want = brute_components(rows)
    assert got == want and 5 < sum(v[2] for v in want.values()) < 120


def test_pipeline_of_an_empty_table_and_of_odd_rows(spark):
    import corpus_pipeline

    text = "a clean document with plain words that nobody has seen before number "
    rows = [(i, text + " ".join(f"w{i}x{j}" for j in range(40)), "en", "s", 0, i) for i in range(6)] + [(None, None, None, None, None, None), (7, "", "en", None, 0, 1), (7, "", "en", None, 0, 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, _pos int")
    for docs in (df, df.limit(0)):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = stage(spark, docs, "")
            assert docs.columns == df.columns
        assert corpus_pipeline.STAGES[-1][1](spark, docs, "").select("doc_id").distinct().count() == docs.count()


def test_clashing_names_in_scans_and_packing(spark):
    rows = [(1, "mail jo@x.org password=hunter2hunter2", 5, "a", 1), (2, None, 6, None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, id long, base string, spans int")
    assert sorted(r["n_email"] for r in pii.scan_personal(df).collect()) == [0, 1] and sorted(r["n_assign"] for r in secrets.scan_secrets(df).collect()) == [0, 1]
    assert secrets.redact(df).columns == df.columns
    path = _tokenizer_assets.path("word_bpe_49k.json")
    clash = df.withColumnRenamed("base", "length").withColumnRenamed("spans", "offset")
    assert {r["id"] for r in packing.pack_documents(clash, path, 2).collect()} == {1, 2}
    lang = df.withColumn("lang", F.lit("en")).withColumn("source", F.lit(None).cast("string"))
    assert {r["id"] for r in quality.judge_documents(lang).collect()} == {1, 2}


def test_near_duplicates_with_ties(spark):
    """Rows of one id with different texts, equal texts under several ids, ids in any order."""
    t = [" ".join(f"w{i}" for i in range(k, k + 40)) for k in (0, 500, 1000)]
    rows = [(5, t[0]), (5, t[1]), (3, t[0]), (9, t[1]), (9, t[1]), (1, t[2])]
    got = sorted((r["id"], r["component"], r["kept"]) for r in near_dups.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == [(1, 1, True), (3, 3, True), (5, 3, False), (5, 5, True), (9, 5, False), (9, 5, False)]
