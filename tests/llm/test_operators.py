"""Text operators against plain versions on small fixtures, with nulls, empty and long texts, ties, repeated rows, empty
tables and columns of clashing names."""

from __future__ import annotations

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from heatsplit.llm import brown, decontam, fertility, hierbayes, minhash, packed, pieces, rans, secrets, substring, toxicity
from heatsplit.llm.common import WORD, lower_ascii
from heatsplit.llm.components import components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, node long, spans string, h long"


def documents(seed=1, n=60):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(300)] + ["Thé", "naïve,", "Ünder", "the", "of", "The"]
    make = lambda k: " ".join(rng.choice(words) for _ in range(k))
    texts = [make(rng.randint(1, 200)) for _ in range(n)]
    base = make(120)
    texts += [base, base, base.replace("w1", "x1"), base[: len(base) // 2], base + " " + make(5), make(40) + "\n" + base]
    texts += ["", "one", "one two", "a\tb\x0bc\x0cd\re\nf", "  ", "ONE two", make(3000), "日本語 テキスト 😀 🙂", "▁literal ▁▁ mark", "x" * 5000, "a  b   c"]
    out = [(i, t) for i, t in enumerate(texts)] + [(900, None), (None, make(30)), (None, None)]
    return out


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en" if (i or 0) % 2 else None, "s", 1, 2, "clash", 3) for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def rows():
    return documents()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return frame(spark, rows).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def words_of(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def keyed(df):
    return {r["doc_id"]: r for r in df.collect()}


def test_words_as_bytes_are_the_same(rows):
    for _, t in rows:
        t = (t or "") + "\x85\xa0  \x1c\x1f"
        assert [w.encode() for w in WORD.findall(t)] == t.encode().split()
        assert lower_ascii(t).encode() == t.encode().lower()


def test_packed_round_trip():
    a, b = np.array([5, 1, 2**63], np.uint64), np.array([1, 1, 1], np.uint64)
    assert all((x == y).all() for x, y in zip(packed.unpack(packed.pack(a, b)), (a, b)))


# quality rules


def brute_base(t):
    w = words_of(t)
    win = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    covered = {j for i, x in enumerate(win) if win.count(x) > 1 for j in range(i, i + 5)}
    lines = [x for x in (t or "").split("\n") if words_of(x)]
    return len(w), sum(map(len, w)), sum((t or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered)


def test_fertility(spark, rows, none):
    extra = [(1000, "a b c d e " * 4), (1001, "x#y\nl m\nl m\n\n \nq"), (1002, "p q r s t u v p q r s t z")]
    some = [r for r in rows if len(r[1] or "") < 2000] + extra
    got = fertility.fertility_rules(frame(spark, some)).collect()
    assert len(got) == len(some)
    want = sorted(((i if i is not None else -1), *brute_base(t)) for i, t in some)
    assert want == sorted(((r["doc_id"] if r["doc_id"] is not None else -1), r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in got)
    for r in got:
        assert r["base_failed"] == (r["n_words"] < 10 or 100 * r["n_repeat_words"] > 20 * r["n_words"])
        assert not (r["base_failed"] and r["kept"])
    assert fertility.fertility_rules(none).count() == 0


def test_fertility_counts_tokens_of_words():
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=fertility.default_vocabularies()[0])
    p = fertility._Pieces(*fertility.default_vocabularies())
    words = ["hello", "日本語テキスト", "\U0001f9ff"]
    p.add({w.encode() for w in words})
    for w in words:
        ids, second = p.known[w.encode()]
        assert np.frombuffer(ids, "<u2").tolist() == m.encode(w) and second == len(p.second.encode_ordinary(" " + w))
    assert p.is_byte[np.frombuffer(p.known["\U0001f9ff".encode()][0], "<u2")].any()
    assert p.is_byte.tolist() == [m.is_byte(i) for i in range(m.get_piece_size())]


def test_fertility_word_cache_keeps_words_in_use(monkeypatch):
    monkeypatch.setattr(fertility, "CACHE_ENTRIES", 4)
    p = fertility._Pieces(*fertility.default_vocabularies())
    for i in range(30):
        words = {b"often", *(f"once{i}x{j}".encode() for j in range(3))}
        p.add(words)
        assert words <= p.known.keys() and len(p.known) <= 4 + 4 and len(p.older) <= 4 + 4


def test_repeated_windows_and_base_counts_of_odd_texts():
    rng = random.Random(5)
    for _ in range(200):
        words = [rng.choice((b"a", b"b", b"c")) for _ in range(rng.randrange(40))]
        at = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
        assert fertility.repeat_words(words) == len({i + j for i, w in enumerate(at) if at.count(w) > 1 for j in range(5)})
    text = "a\u00a0b\x1cc \x0bd\x85e\r\n \t\n#x\n \t\n#x\f\n#x"
    words = [w.encode() for w in ("a\u00a0b\x1cc", "d\x85e", "#x", "#x", "#x")]
    assert fertility.base_counts(text) == (words, 5 + 3 + 3 * 2, 3, 1, 0)  # lines without a word and "#x\f" are no copies


def test_rejects_words_without_merges(spark):
    plain = [(i, "the of and to in is for that with this " * 2 + f"number {i} again there they were") for i in range(80)]
    rng = random.Random(1)
    odd = [(500, " ".join("".join(rng.choice("qzxvjkw#7") for _ in range(9)) for _ in range(30)))]
    got = keyed(fertility.fertility_rules(spark.createDataFrame([(i, t, "en") for i, t in plain + odd], "doc_id long, text string, lang string")))
    assert not got[500]["base_failed"] and not got[500]["kept"]


def test_bands_reject_texts_that_are_partly_broken(spark):
    rng = random.Random(7)
    common = "the of and to in is for that with this there they were again number people water other after through little before great house small world never under between".split()
    junk = lambda: "".join(rng.choice("qzxvjkwbg") for _ in range(7))
    make = lambda n, share: " ".join(junk() if rng.random() < share else rng.choice(common) for _ in range(n))
    rows = [(i, make(rng.choice((20, 60, 150, 400)), 0), "en") for i in range(400)] + [(1000 + i, make(120, 0.15), "en") for i in range(30)]
    rows += [(2000 + i, make(120, 0), "en") for i in range(20)] + [(3000, " ".join(rng.choice("the of and to in is".split()) for _ in range(120)), "en")]
    got = keyed(fertility.fertility_rules(spark.createDataFrame(rows, "doc_id long, text string, lang string")))
    assert not any(got[1000 + i]["kept"] or got[1000 + i]["base_failed"] for i in range(30))
    assert not got[3000]["kept"] and not got[3000]["base_failed"]  # low entropy
    plain = [r["kept"] for i, r in got.items() if (i < 1000 or 2000 <= i < 3000) and not r["base_failed"]]
    assert len(plain) > 350 and sum(plain) >= 0.95 * len(plain)


# near duplicates


def brute_components(rows, size, percent):
    sets = {}
    for i, t in rows:
        w = words_of(lower_ascii(t or ""))
        sets[i] = {tuple(w[j : j + size]) for j in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for x in ids:
        for y in ids:
            if x < y and sets[x] and sets[y] and 100 * len(sets[x] & sets[y]) >= percent * len(sets[x] | sets[y]):
                a, b = find(x), find(y)
                parent[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("size", [2, 5])
def test_near_duplicates(spark, size):
    rng = random.Random(5)
    rows = [r for r in documents(2, 30) if r[0] is not None]
    base = [f"b{i}" for i in range(100)]
    for j in range(40):  # a chain of near copies, more than a compared chunk in all
        copy = base[:]
        for _ in range(j % 8):
            copy[rng.randrange(100)] = f"c{j}"
        rows.append((2000 + j, " ".join(copy)))
    got = keyed(minhash.near_duplicates(frame(spark, rows), size))
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in got.items()} == brute_components(rows, size, 80)
    assert all(r["kept"] == (i == r["component_id"]) for i, r in got.items())


def test_near_duplicates_edges(spark, none):
    assert minhash.near_duplicates(none).count() == 0
    rows = [(1, "a b c"), (1, "a b c"), (2, "a b c"), (None, "a b c"), (None, "z y x"), (3, None), (4, "")]
    out = minhash.keep_one(frame(spark, rows)).collect()
    ids = [r["doc_id"] for r in out]
    assert sorted(x for x in ids if x is not None) == [1, 3, 4]
    got = minhash.near_duplicates(frame(spark, rows)).collect()
    assert sorted(str(r["component_id"]) for r in got) == ["1", "1", "1", "1", "3", "4", "None"]
    assert minhash.keep_one(none).columns == none.columns


def test_near_duplicates_of_rows_that_share_an_id(spark):
    one, two = " ".join(f"a{i}" for i in range(60)), " ".join(f"b{i}" for i in range(60))
    near = two.replace("b30", "x")  # five of its shingles differ
    rows = [(5, one), (5, two), (5, two), (5, ""), (5, "  "), (7, near), (3, one), (None, near), (None, "alone in the world as it is"), (None, "alone in the world as it is"), (9, "quite another text than these are")]
    got = sorted((str(r["doc_id"]), r["n_shingles"], str(r["component_id"]), r["kept"]) for r in minhash.near_duplicates(frame(spark, rows)).collect())
    assert got == sorted([
        ("5", 56, "3", False), ("5", 56, "5", True), ("5", 56, "5", True), ("5", 0, "5", True), ("5", 0, "5", True), ("7", 56, "5", False),
        ("3", 56, "3", True), ("None", 56, "5", False), ("None", 3, "None", True), ("None", 3, "None", True), ("9", 2, "9", True),
    ])
    kept = minhash.keep_one(frame(spark, rows).selectExpr("doc_id", "text", "1 as high", "2 as `near duplicate`"))
    assert kept.columns == ["doc_id", "text", "high", "near duplicate"]
    left = sorted((str(r["doc_id"]), r["text"]) for r in kept.collect())
    assert left == sorted([("5", two), ("5", ""), ("5", "  "), ("3", one), ("None", "alone in the world as it is"), ("None", "alone in the world as it is"), ("9", "quite another text than these are")])


def test_missed_links_are_rare():
    assert minhash.least_matches(96, 0.8) >= 50
    assert minhash.least_matches(96, 0.8, 0.01) > minhash.least_matches(96, 0.8)


def test_components(spark):
    edges = [(i, i + 1) for i in range(50)] + [(100, 200), (200, 150), (7, 7)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(51)}, **{100: 100, 150: 100, 200: 100}}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# toxicity


def test_toxicity_learns(spark, none):
    rng = random.Random(3)
    rows = [(i, " ".join(rng.choice("alpha beta gamma delta epsilon zeta eta theta".split()) for _ in range(30)) + (" vile scum" if i % 3 == 0 else "")) for i in range(300)]
    docs = frame(spark, [*rows, (900, None), (901, ""), (900, None)])
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(300)] + [(None, 1), (5, None)], "doc_id long, toxic int")
    got = toxicity.toxicity(docs, labels).collect()
    assert len(got) == 303 and all(0 <= r["score"] <= 1 for r in got)
    held = [r for r in got if r["held_out"] and r["doc_id"] < 300]
    assert held and all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got)
    assert all(r["predicted"] == int(r["doc_id"] % 3 == 0) for r in held)
    kept = toxicity.drop_toxic(docs, labels)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} >= {900, 901}
    assert toxicity.toxicity(none, labels).count() == 0
    assert all(r["score"] == 0.5 for r in toxicity.toxicity(docs, labels.limit(0)).collect())


def test_ftrl_is_sparse_and_right():
    m = toxicity.Ftrl(bits=8, l1=0.5)
    rng = np.random.default_rng(0)
    for _ in range(2000):
        x = np.unique(np.concatenate([[0], rng.integers(2, 200, 10)]))
        y = int(rng.random() < 0.5)
        m.update(np.unique(np.concatenate([x, [1]])) if y else x, y)
    slots, weights = m.sparse()
    assert weights[slots == 1][0] > 2 and len(slots) < len(np.flatnonzero(m.n))


# pieces


def brute_best(text, table):
    best = {0: (0.0, [])}
    for end in range(1, len(text) + 1):
        options = [(best[end - n][0] + s, n, best[end - n][1] + [i]) for i, (p, s) in enumerate(table) for n in [len(p)] if n <= end and text[end - n : end] == p and end - n in best]
        if options:
            top = max(o[0] for o in options)
            _, _, path = max((o for o in options if o[0] == top), key=lambda o: o[1])
            best[end] = (top, path)
    return best[len(text)]


def test_best_segmentation_against_brute_force():
    rng = random.Random(4)
    for _ in range(60):
        table = [(c, -rng.uniform(3, 9)) for c in "ab▁"]
        for _ in range(12):
            p = rng.choice(["", "▁"]) + "".join(rng.choice("ab") for _ in range(rng.randint(1, 4)))
            if p not in dict(table):
                table.append((p, -rng.uniform(1, 12)))
        c = pieces.Codec(table=table)
        text = "".join(rng.choice("ab  ") for _ in range(25))
        got = c.encode(text).tolist()
        assert abs(sum(table[i][1] for i in got) - brute_best("▁" + text.replace(" ", "▁"), table)[0]) < 1e-9
        assert c.decode(np.array(got)) == text


def unigram_file(path, pieces_, byte_ids):
    """A model file of the library's own for (piece, score) by id, with byte fallback and unchanged texts."""
    import struct

    def number(n):
        out = b""
        while n > 127:
            out, n = out + bytes([n & 127 | 128]), n >> 7
        return out + bytes([n])

    part = lambda field, body: number(field << 3 | 2) + number(len(body)) + body
    flag = lambda field, n: number(field << 3) + number(n)
    body = b""
    for i, (p, s) in enumerate(pieces_):
        kind = 2 if i == 0 else 6 if i in byte_ids else 1 if s is not None else 3
        body += part(1, part(1, p.encode()) + b"\x15" + struct.pack("<f", s or 0.0) + flag(3, kind))
    body += part(2, flag(3, 1) + flag(4, len(pieces_)) + flag(35, 1)) + part(3, part(1, b"identity") + flag(3, 1) + flag(4, 0) + flag(5, 1))
    path.write_bytes(body)
    return str(path)


def test_pieces_equal_the_library_on_real_texts(spark, sf, tmp_path):
    """The published pieces with our probabilities, as a unigram model: the library's own search gives the same ids."""
    import sentencepiece

    published = sentencepiece.SentencePieceProcessor(model_file=pieces.default_model())
    ours = pieces.Codec()
    normal = [i for i in range(published.get_piece_size()) if not (published.is_byte(i) or published.is_control(i) or published.is_unknown(i))]
    scores = pieces.log_probabilities({i: published.get_score(i) for i in normal})
    assert abs(sum(np.exp(list(scores.values()))) - 1) < 1e-9
    file = unigram_file(tmp_path / "unigram.model", [(published.id_to_piece(i), scores.get(i)) for i in range(published.get_piece_size())], set(ours.bytes_at.values()))
    library = sentencepiece.SentencePieceProcessor(model_file=file)
    same = groups = 0
    texts_ = [r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    worth = lambda ids: sum(scores.get(i, 0.0) for i in ids)
    for text in texts_:
        words = text.split(" ")
        for at in range(0, len(words), 20):  # the library adds up in single precision, which decides otherwise in long texts
            part = " ".join(words[at : at + 20])
            want, got = library.encode(part), ours.encode(part).tolist()
            assert -1e-9 < worth(got) - worth(want) < 1e-3  # never worse, and better by rounding at most
            same, groups = same + (got == want), groups + 1
    assert groups > 1000 and same >= 0.97 * groups
    again = pieces.Codec(model=file)  # a unigram file keeps its own scores
    assert again.encode(texts_[1]).tolist() == ours.encode(texts_[1]).tolist()
    whole = ours.encode("straightforward international understanding")
    assert len(whole) == 3


def test_pieces_of_a_very_long_word():
    c = pieces.Codec()
    text = "abcdefghij" * 30_000 + "é日" * 10_000
    assert c.decode(c.encode(text)) == text


def test_pieces_round_trip(docs, rows, none):
    got = pieces.encode_digest(docs).collect()
    assert len(got) == len(rows) and all(r["round_trip"] for r in got)
    coded = pieces.encode(docs)
    back = {r["doc_id"]: r["text"] for r in pieces.decode(coded).collect() if r["doc_id"] is not None}
    assert back == {i: t or "" for i, t in rows if i is not None}
    out = pieces.with_tokens(docs)
    assert "text" not in out.columns and out.where("round_trip").count() == len(rows)
    assert pieces.encode_digest(none).count() == 0 and pieces.with_tokens(none).count() == 0


# token files


def test_block_round_trip_and_checkpoints():
    rng = np.random.default_rng(1)
    for n in (0, 1, 7, 5000):
        ids = rng.zipf(1.3, n) % 5000
        used, counts = np.unique(ids if n else np.array([3]), return_counts=True)
        table = rans.Frequencies(used, counts.astype(float), bits=14 if n < 5000 else 16)
        payload = rans.encode_block(ids, table, lanes=16, check_rows=20)
        block = rans.Block(payload)
        assert block.decode(table).tolist() == ids.tolist()
        parts = [block.part(k, table).tolist() for k in reversed(range(len(block.points)))]
        assert sum(reversed(parts), []) == ids.tolist()
        if n == 5000:
            assert len(block.points) > 10
            bad = bytearray(payload)
            bad[len(bad) // 2] ^= 1
            with pytest.raises(ValueError):
                rans.Block(bytes(bad)).decode(table)
    with pytest.raises(ValueError):
        rans.encode_block(np.array([4999]), rans.Frequencies(np.array([1]), np.array([1.0])))


def test_token_files(spark, docs, rows, none, tmp_path):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(rans.default_vocabulary())
    want, start = [], 0
    for i, text in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or "")):
        ids = t.encode(text or "", add_special_tokens=False).ids + [1]
        want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    got = [tuple(r) for r in rans.token_files(docs, str(tmp_path / "files")).orderBy("start").collect()]
    assert got == want
    ids = rans.read(spark, str(tmp_path / "files"), with_ids=True).where("doc_id = 3").first()["ids"]
    assert ids == t.encode(dict(rows)[3], add_special_tokens=False).ids + [1]
    assert rans.token_files(none).count() == 0


def test_word_ids_equal_the_library():
    w = rans.WordIds(rans.default_vocabulary())
    texts = ["ΣΑΣ. İstanbul éte café. don't <|endoftext|> a<|startoftext|>b １２３ ß ẞ, ͅα ᾳ. ŉ x\x1cz", "Hello, World! a.b c:d 日本語。 😀!", "éte ́x"]
    want = [t.ids for t in w.tokenizer.encode_batch(texts, add_special_tokens=False)]
    assert [np.frombuffer(x, w.width).tolist() for x in w.encode(pa.array([*texts, None, '', '  ']))] == [*want, [], [], []]


# quality


def test_quality_shrinks_sparse_sites(spark, none):
    rng = random.Random(8)
    rows = []
    for i in range(400):
        good = i % 4 != 0
        words = " ".join(rng.choice("alpha beta gamma delta omega sigma".split()) + str(rng.randrange(200)) for _ in range(40))
        rows.append((i, words if good else " ".join(w + "%%%" for w in words.split()), "en", "big" if i % 2 else f"rare{i}" if i > 390 else "other"))
    docs = spark.createDataFrame([*rows, (900, None, None, None), (901, "", "en", None)], "doc_id long, text string, lang string, source string")
    labels = spark.createDataFrame([(i, int(i % 4 != 0)) for i in range(400)], "doc_id long, quality int")
    chain = hierbayes.levels(F.col("source"), F.col("lang"))
    judged = lambda d, y: hierbayes.quality(hierbayes.evidence(d, hierbayes.trained(d, y), chain))
    got = keyed(judged(docs, labels))
    assert len(got) == 402
    assert all(got[i]["kept"] == (i % 4 != 0) for i in range(400) if got[i]["held_out"])
    spread = lambda s: abs(s - 0.75)
    assert max(spread(got[i]["site_posterior"]) for i in range(392, 400, 2)) < 0.1
    assert got[1]["site_posterior"] > 0.9  # only good documents on the big site
    assert judged(none, labels).count() == 0
    assert all(abs(r["document_score"] - 0.5) < 1e-9 for r in judged(docs, labels.limit(0)).collect())


def brute_posteriors(found):
    """(levels, logit) of all rows -> levels -> posteriors, level by level."""
    import math

    p = [(tuple(c), 1 / (1 + math.exp(-x))) for c, x in found]
    mean = min(max(sum(x for _, x in p) / len(p), 1e-4), 1 - 1e-4)
    known = {(): mean}
    for depth in range(1, max(len(c) for c, _ in p) + 1):
        groups = {}
        for c, x in p:
            if len(c) >= depth:
                groups.setdefault((c[depth - 1], c[depth - 2] if depth > 1 else ()), []).append(x)
        prior = {g: known[above] for g, above in groups}
        within = [prior[g] * (1 - prior[g]) for g, _ in groups]
        between = sum((sum(x) / len(x) - prior[k[0]]) ** 2 - w / len(x) for (k, x), w in zip(groups.items(), within)) / len(groups)
        p_ = sum(within) / len(groups)
        k = min(max(p_ / between - 1 if between > 0 else hierbayes.STRENGTH[1], hierbayes.STRENGTH[0]), hierbayes.STRENGTH[1])
        for (g, _), x in groups.items():
            known[g] = (sum(x) + k * prior[g]) / (len(x) + k)
    return mean, {c: [known[g] for g in c] for c, _ in p}


def test_quality_of_documents_and_pages_by_level(spark, sf):
    """Posteriors of every level, combined scores and verdicts against a plain version, on the whole tables."""
    import math

    docs, labels, pages = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels", "pages"))
    got = hierbayes.documents_and_pages(docs, labels, pages).collect()
    assert len(got) == docs.count() + pages.count() and sum(r["doc_id"] is None for r in got) == pages.count()
    weights = hierbayes.trained(docs, labels)
    for key, found in (("doc_id", hierbayes.evidence(docs, weights, hierbayes.levels(F.col("source"), F.col("lang")))), ("page_id", hierbayes.evidence(pages, weights, hierbayes.url_levels(F.col("url")), "page_id", hierbayes.page_text(F.col("html"))))):
        rows_ = found.collect()
        mean, posteriors = brute_posteriors([(r["levels"], r["logit"]) for r in rows_])
        mine = {r[key]: r for r in got if r[key] is not None}
        assert len(mine) == len(rows_) and max(len(r["levels"]) for r in rows_) in (2, 3)
        for r in rows_:
            chain, out = posteriors[tuple(r["levels"])], mine[r["doc_id"]]
            logit = lambda x: math.log(x / (1 - x))
            score = 1 / (1 + math.exp(-(r["logit"] + hierbayes.SITE_WEIGHT * (logit(chain[-1]) - logit(mean)))))
            assert abs(out["site_posterior"] - chain[0]) < 1e-9 and abs(out["section_posterior"] - chain[-1]) < 1e-9
            assert abs(out["score"] - score) < 1e-9 and out["kept"] == (out["score"] >= 0.5)


def test_levels_of_urls(spark):
    urls = {
        "https://Blog.A.example.com:80/en/news/x.html?q=/a/b#t": ["=blog.a.example.com", "=blog.a.example.com/=en", "=blog.a.example.com/=en/=news"],
        "http://a.example/p": ["=a.example"], "a.example//en//p/": ["=a.example", "=a.example/=en", "=a.example/=en/=p"], "": ["="], None: ["-"],
        "http://u:p@h.example/1/2/3/4/5": ["=h.example", "=h.example/=1", "=h.example/=1/=2"],
    }
    for r in spark.createDataFrame([(u,) for u in urls], "url string").select("url", hierbayes.url_levels(F.col("url")).alias("l")).collect():
        assert r["l"] == urls[r["url"]], r["url"]
    page = "<html><head><style>p{}</style><script>var t='</p>';</script></head><body><nav>menu</nav><!-- ad --><p>One &amp; two.<p>Three<br>four</p></body></html>"
    assert spark.createDataFrame([(page,)], "h string").select(hierbayes.page_text(F.col("h"))).first()[0].split() == ["One", "&", "two.Three", "four"]


# language model


def test_brown_base_scores(docs, rows, none):
    import math

    got = brown.score(docs, own=20, classes=8).collect()
    fold = lambda i: zlib.crc32(str(i).encode()) % 5 if i is not None else 0
    tokens = [(i, words_of(lower_ascii(t or "")) + [None]) for i, t in rows]
    counts, n = {}, 0
    for i, w in tokens:
        if fold(i) != 1:
            n += len(w)
            for x in w:
                counts[x] = counts.get(x, 0) + 1
    v = len(counts)
    want = sorted((str(i), fold(i) == 1, len(w), sum(x in counts for x in w), n, round(sum(math.log10((counts.get(x, 0) + 0.5) / (n + 0.5 * (v + 1))) for x in w), 6)) for i, w in tokens)
    assert want == sorted((str(r["doc_id"]), r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in got)
    assert all(r["score"] < 0 and r["perplexity"] >= 1 for r in got)
    assert brown.score(none).count() == 0


def test_exchange_finds_alternating_classes():
    rng = random.Random(2)
    seq = [0] + [x for _ in range(3000) for x in (rng.randint(1, 6), rng.randint(7, 12))]
    pairs = np.zeros((13, 13))
    for a, b in zip(seq, seq[1:]):
        pairs[a, b] += 1
    label = brown.exchange(pairs, 3, 10)
    assert len(set(label[1:7])) == 1 and len(set(label[7:])) == 1 and label[1] != label[7] and label[0] == 0


def test_words_of_one_ending_get_classes_by_their_neighbours(spark):
    rng = random.Random(12)
    pick = lambda x: rng.choice([f"{x}{i}" for i in range(6)] * 6 + [f"{x}{i}same" for i in range(30)])
    docs = spark.createDataFrame([(i, " ".join(pick(x) for _ in range(15) for x in "pq")) for i in range(300)], "doc_id long, text string")
    model, counts = brown.train(docs, own=12, classes=3)
    end = brown.ending(b"same")
    cls = lambda x: {int(model.label[model.units.of(np.array([brown.xxhash.xxh3_64_intdigest(f"{x}{i}same".encode())], np.uint64), np.array([end]))[0]]) for i in range(30)}
    assert len(cls("p")) == len(cls("q")) == 1 and cls("p") != cls("q")
    table = counts.toPandas()
    assert model.units.size == 1 + 72 + brown.ENDINGS and int(table["c"].sum()) == 300 * 31


def test_brown_cuts_each_text_once(spark, docs, rows):
    read = spark.sparkContext.accumulator(0)

    def seen(batches):
        for batch in batches:
            read.add(batch.num_rows)
            yield batch

    brown.score(docs.select("doc_id", "text").mapInArrow(seen, "doc_id long, text string"), own=20, classes=8).collect()
    assert read.value == len(rows)


def test_brown_chunks_keep_every_token(rows, monkeypatch):
    """Small and large chunks hold every token of every text, with null ids, null texts and codes beyond 16 bits."""
    many = [*rows, (77, " ".join(f"v{i}" for i in range(70_000)))]
    columns = [pa.array(range(len(many)), pa.int64()), pa.array([i for i, _ in many], pa.int64()), pa.array([t for _, t in many]), pa.array([k % 3 > 0 for k in range(len(many))])]
    batch = pa.RecordBatch.from_arrays(columns, ["row", "doc_id", "text", "train"])
    number = lambda w: brown.xxhash.xxh3_64_intdigest(w.encode())
    want = [(k, i, k % 3 > 0, [*map(number, words_of(lower_ascii(t or ""))), brown.END]) for k, (i, t) in enumerate(many)]
    for size in (1, 1 << 30):
        monkeypatch.setattr(brown, "CHUNK", size)
        got = []
        for trained, hashes, endings, codes, row, doc, known, sizes in brown.chunks(brown._encode(iter([batch]))):
            assert len(np.unique(hashes)) == len(hashes) and codes.max() < len(hashes) == len(endings)
            ends = np.cumsum(sizes)
            got += [(int(r), int(d) if x else None, bool(e <= trained), hashes[codes[e - n : e]].tolist()) for r, d, x, n, e in zip(row, doc, known, sizes, ends)]
        assert sorted(got, key=lambda x: x[0]) == want


def test_best_classes_as_one_word_at_a_time():
    rng = np.random.default_rng(5)
    size, words = 7, 60
    lines = rng.poisson(rng.choice([0, 0, 0.4, 9], (words, 2 * size + 1))).astype(float)
    lines[:, -1] = np.minimum(lines[:, -1], 2)
    old = rng.integers(1, size, words)
    lines[np.arange(words), old] += lines[:, -1]  # a word after itself is also its class after itself
    lines[np.arange(words), size + old] += lines[:, -1]
    table = rng.poisson(rng.choice([60, 200, 900], (size, size))) + 10.0
    want = []
    for line, home in zip(lines, old):
        out, into, ww = line[:size].copy(), line[size:-1].copy(), line[-1]
        out[home] -= ww
        into[home] -= ww
        rest = table.copy()
        rest[home, :] -= out
        rest[:, home] -= into
        rest[home, home] -= ww
        gain = brown.gains(np.maximum(rest, 0), out, into, ww)
        best = int(np.argmax(gain))
        want.append(best if gain[best] > gain[home] + 1e-9 else home)
    assert brown.best_classes(table, brown._log(table), lines, old).tolist() == want and len(set(want)) > 2


def brown_parts(model, counts):
    """hash -> (count, class) of every training word, and the log10 transition table."""
    table = counts.collect()
    h = np.array([np.int64(r["h"]) for r in table]).view(np.uint64)
    cls = model.label[model.units.of(h, np.array([r["ending"] for r in table]))]
    return {int(x): (r["c"], int(k)) for x, r, k in zip(h, table, cls)}


def test_brown_probabilities_sum_to_one(spark):
    rng = random.Random(21)
    rows = [(i, " ".join(rng.choice("abcdefgh") + str(int(rng.paretovariate(1))) for _ in range(30))) for i in range(120) if zlib.crc32(str(i).encode()) % 5 != 1]
    model, counts = brown.train(frame(spark, rows).select("doc_id", "text"), own=20, classes=6)
    known = brown_parts(model, counts)
    for before in range(6):
        seen = sum(10 ** (model.transition[before][k] + model.emission_base[k]) * (c + 0.5) for c, k in known.values())
        unseen = sum(10 ** (model.transition[before][k] + model.emission_base[k]) * 0.5 for k in range(6))  # each class keeps a share for words that training lacks
        assert abs(seen + unseen - 1) < 1e-9


def test_brown_scores_by_hand(spark):
    """Score and likelihood of every text from class counts that are made here from the texts themselves."""
    import math

    rng = random.Random(22)
    rows = [(i, " ".join(rng.choice("abcdefgh") + str(int(rng.paretovariate(1))) for _ in range(rng.randint(0, 40)))) for i in range(150)]
    fold = lambda i: zlib.crc32(str(i).encode()) % 5
    docs = frame(spark, rows)
    got = keyed(brown.score(docs, own=20, classes=6))
    training = [words_of(t) for i, t in rows if fold(i) != 1]
    model, counts = brown.train(frame(spark, [r for r in rows if fold(r[0]) != 1]).select("doc_id", "text"), own=20, classes=6)
    known = brown_parts(model, counts)
    number = lambda w: brown.xxhash.xxh3_64_intdigest(w.encode())
    of = lambda w: known[number(w)][1] if number(w) in known else int(model.label[model.units.of(np.array([number(w)], np.uint64), np.array([brown.ending(w.encode())]))[0]])
    pairs, first = np.zeros((6, 6)), int(model.label[0])
    for words in training:
        chain = [first, *map(of, words), first]
        for x, y in zip(chain, chain[1:]):
            pairs[x, y] += 1
    in_class, kinds, n = pairs.sum(0), np.zeros(6), {}
    for words in training:
        for w in words:
            n[w] = n.get(w, 0) + 1
    for w in n:
        kinds[of(w)] += 1
    kinds[first] += 1  # the end
    prior = (in_class + 0.5) / (in_class.sum() + 3)
    move = (pairs + brown.TRANSITION_WEIGHT * prior) / (pairs.sum(1, keepdims=True) + brown.TRANSITION_WEIGHT)
    for i, t in rows:
        words, before, want = words_of(t), first, 0.0
        for w in [*words, None]:
            k, c = (first, len(training)) if w is None else (of(w), n.get(w, 0))
            want += math.log10(move[before, k]) + math.log10((c + 0.5) / (in_class[k] + 0.5 * (kinds[k] + 1)))
            before = k
        assert abs(got[i]["score"] - want) < 1e-6, i


# decontamination


def brute_hits(t, items, window):
    w = decontam.normal_words(t)
    hit, named = set(), set()
    for item, text in items:
        v = decontam.normal_words(text)
        if not v:
            continue
        n = min(window, len(v))
        wins = {tuple(v[i : i + n]) for i in range(len(v) - n + 1)}
        for i in range(len(w) - n + 1):
            if tuple(w[i : i + n]) in wins:
                hit |= set(range(i, i + n))
                named.add(item)
    return len(w), len(hit), named


@pytest.mark.parametrize("window,most", [(4, 1000), (4, 5), (13, 1000)])
def test_decontamination(spark, window, most, none):
    rng = random.Random(6)
    make = lambda n: " ".join(rng.choice("abcd") for _ in range(n))
    items = [(str(i), make(rng.randint(1, 20))) for i in range(12)] + [("97", ""), ("98", None), ("10x", "A-b, C!"), ("9", "é1 É2")]
    rows = [(i, make(rng.randint(0, 60))) for i in range(30)] + [(500, None), (501, "x É1 é1! É2 y"), (501, "A b c")]
    bench = spark.createDataFrame(items, "item_id string, text string")
    got = sorted((r["doc_id"], r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) for r in decontam.contamination(frame(spark, rows), bench, window, most=most).collect())
    want = []
    for i, t in rows:
        n, hit, named = brute_hits(t, items, window)
        want.append((i, n, hit, len(named), hashlib.sha256(",".join(sorted(named)).encode()).hexdigest(), hit > 0 and 20 * hit >= n))
    assert got == sorted(want)
    kept = decontam.remove_spans(frame(spark, rows), bench, window, most=most)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(w[0] for w in want if not w[5]) and kept.columns == none.columns
    assert decontam.contamination(none, bench).count() == 0
    assert decontam.contamination(frame(spark, rows), bench.limit(0)).where("n_hit > 0").count() == 0


@pytest.mark.parametrize("most", [1000, 1])
def test_shards_judge_together(spark, most):
    bench = spark.createDataFrame([(1, "p q r"), (2, "s t u"), (3, "v w x")], "item_id long, text string")
    texts = {1: "keep " * 94 + "p q r end s t u", 2: "keep " * 97 + "p q r", 3: "keep " * 97 + "s p q r t u", 4: None, 5: "p q r", 6: "keep " * 194 + "p q r s t u"}
    docs = spark.createDataFrame([(i, t, "clash") for i, t in texts.items()], "doc_id long, text string, Starts string")
    marked = {r["doc_id"] for r in decontam.contamination(docs, bench, 3, most=most).collect() if r["contaminated"]}
    kept = decontam.remove_spans(docs, bench, 3, most=most)
    assert marked == {1, 5} and kept.columns == docs.columns and set(keyed(kept)) == set(texts) - marked
    cut = keyed(decontam.remove_spans(docs, bench, 3, most=most, excise=True))
    assert cut[3]["text"] == "keep " * 97 + "s  t u" and cut[2]["text"] == "keep " * 97 and cut[3]["Starts"] == "clash"
    assert set(keyed(decontam.remove_spans(docs, bench, 3, most=most, longest=5))) == {2, 3, 4}


def test_items_without_an_id_are_hit_but_not_named(spark):
    bench = spark.createDataFrame([(None, "p q r"), (3, "v w x"), (None, None)], "item_id long, text string")
    docs = spark.createDataFrame([(1, "p q r"), (2, "v w x p q r"), (3, "p q")], "doc_id long, text string")
    got = keyed(decontam.contamination(docs, bench, 3))
    assert [(got[i]["n_hit"], got[i]["n_items"], got[i]["contaminated"]) for i in (1, 2, 3)] == [(3, 0, True), (6, 1, True), (0, 0, False)]
    assert got[2]["items_sha256"] == hashlib.sha256(b"3").hexdigest() and got[1]["items_sha256"] == hashlib.sha256(b"").hexdigest()
    assert {r["doc_id"] for r in decontam.remove_spans(docs, bench, 3).collect()} == {3}


def test_spans_are_cut_out(spark):
    bench = spark.createDataFrame([(1, "p q r s")], "item_id long, text string")
    text = "keep " * 100 + "P, q; r s! end"
    out = decontam.remove_spans(spark.createDataFrame([(1, text)], "doc_id long, text string"), bench, 4, excise=True).first()["text"]
    assert out == "keep " * 100 + "! end"
    assert decontam.remove_spans(spark.createDataFrame([(1, text)], "doc_id long, text string"), bench, 4, longest=3).count() == 0


# secrets


def test_secrets_and_redaction(spark, none):
    texts = {
        1: "é password: token: abcdefghijklmnop", 2: 'SECRET = "Ab1/+_.=-xyz9" and api_key:short', 3: "AKIAABCDEFGHIJKLMN0 AKIASHORT", 4: "0123456789abcdef deadbeef",
        5: "aGVsbG8gd29ybGQhIHRoaXMgaXMgYSB0ZXN0IQ", 6: "antidisestablishmentarianismxyz ABCDEFGHIJKLMNOPQRSTUVWXYZ one-two-three-four-five-six", 7: None, 8: "", 9: "tokentoken=aaaaaaaaaaaaaaaa", 10: "passwd='0123456789abcdef0123'",
    }
    docs = spark.createDataFrame([(i, t, "clash") for i, t in texts.items()], "doc_id long, text string, spans string")
    got = keyed(secrets.digest(docs))
    spans = {i: r["spans"] for i, r in got.items()}
    assert spans[1] == "" and spans[2] == "assign:0:23" and spans[3] == "access:0:19" and spans[4] == "hex:0:16"
    assert spans[5] == "entropy:0:38" and spans[6] == "" and spans[7] == "" and spans[8] == ""
    assert spans[9] == "assign:5:27,hex:11:27" and spans[10] == "assign:0:28,hex:8:28"
    assert got[8]["base_sha256"] == hashlib.sha256(b"").hexdigest()
    clean = {r["doc_id"]: r["text"] for r in secrets.redact(docs).collect()}
    assert clean[2].startswith("<secret>") and clean[7] is None and clean[8] == "" and clean[10] == "<secret>'" and clean[4] == "<secret> deadbeef"
    assert secrets.redact(docs).columns == docs.columns and secrets.digest(none).count() == 0


def test_entropy_by_increments(spark):
    import math
    from collections import Counter

    rng = random.Random(9)
    runs = ["".join(rng.choice("abc123XY") for _ in range(rng.randint(20, 60))) for _ in range(20)]
    df = spark.createDataFrame([(r,) for r in runs], "r string")
    for r in df.select("r", secrets.densest_window(df["r"], 20).alias("h")).collect():
        want = max(-sum(c / 20 * math.log2(c / 20) for c in Counter(r["r"][i : i + 20]).values()) for i in range(len(r["r"]) - 19))
        assert abs(r["h"] - want) < 1e-9


def test_long_runs_take_time_in_proportion(spark):
    import time

    rng = random.Random(10)
    run = lambda n: "".join(rng.choice("ABCDEFabcdef0123456789+/") for _ in range(n))
    secrets.digest(spark.createDataFrame([(1, run(50))], "doc_id long, text string")).collect()
    took = {}
    for n in (20_000, 200_000):
        docs = spark.createDataFrame([(1, "é " + run(n))], "doc_id long, text string")
        began = time.time()
        row = secrets.digest(docs).first()
        took[n] = time.time() - began
        assert f"entropy:2:{n + 2}" in row["spans"].split(",")
    assert took[200_000] < 25 * took[20_000] + 5


def test_many_spans_of_a_text(spark):
    """More matches than a block, and spans that others cover, against a plain version of the cover rule."""
    rng = random.Random(14)
    parts = []
    for _ in range(1300):
        parts += [rng.choice(["token=", "", "x ", "AKIA"]) + "".join(rng.choice("0123456789abcdefXYZ+") for _ in range(rng.randint(5, 40)))]
    text = " ".join(parts)
    row = secrets.digest(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    spans = [(x.split(":")[0], int(x.split(":")[1]), int(x.split(":")[2])) for x in row["spans"].split(",")]
    base = [s for s in spans if s[0] != "entropy"]
    assert len(base) > 300 and row["n_hex"] == len([m for m in re.finditer(r"[0-9a-f]{16,}", text)])
    assert [(s, e) for k, s, e in base if k == "assign"] == [m.span() for m in re.finditer(secrets.ASSIGN, text) if len(m.group(1)) >= 12]
    for k, s, e in spans:
        if k == "entropy":
            assert not any(a <= s and b >= e for _, a, b in base)


def test_secrets_stay_native(spark, sf):
    plan = secrets.digest(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


# repeated passages


@pytest.mark.parametrize("most", [1_000_000, 0])
def test_repeats(spark, most, none):
    rng = random.Random(11)
    make = lambda n: [rng.choice("abcdefghij") + str(rng.randrange(40)) for _ in range(n)]
    shared, loop = make(30), make(25)
    texts = [" ".join(make(rng.randint(0, 60)) + (shared if i % 3 == 0 else []) + make(5) + (loop * 3 if i % 7 == 0 else [])) for i in range(30)]
    texts += [texts[3], texts[3], "z " * 100, "", "few words"]
    rows = list(enumerate(texts)) + [(700, None), (None, texts[6])]
    seen, want = set(), []
    for i, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        w = words_of(t)
        gone = set()
        for a in range(len(w) - 19):
            key = tuple(w[a : a + 20])
            if key in seen:
                gone |= set(range(a, a + 20))
            seen.add(key)
        kept = " ".join(x for j, x in enumerate(w) if j not in gone)
        want.append((str(i), len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    docs = frame(spark, rows).repartition(4)
    got = sorted((str(r["doc_id"]), r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring.digest(docs, most=most).collect())
    assert got == sorted(want)
    assert substring.digest(none).count() == 0
    if most:
        assert sum(r["n_removed"] for r in substring.drop_repeats(docs).collect()) == sum(w[2] for w in want)


def test_other_levels(spark):
    docs = spark.createDataFrame([(1, "a b c d e f g h"), (2, "x c d e f y"), (3, "c d e f")], "doc_id long, text string")
    got = {r["doc_id"]: r["kept_text"] for r in substring.drop_repeats(docs, 4, (1, 2)).collect()}
    assert got == {1: "a b c d e f g h", 2: "x y", 3: ""}
    with pytest.raises(ValueError):
        substring.drop_repeats(docs, 4, (4,))


@pytest.mark.parametrize("most", [1_000_000, 0])
def test_repeats_of_rows_that_share_an_id(spark, most):
    rng = random.Random(12)
    text = lambda n, s: " ".join(f"{s}{rng.randrange(10**6)}" for _ in range(n))
    one, two, alone, other = text(30, "a"), text(25, "b"), text(40, "c"), text(50, "d")
    rows = [(5, one), (5, one), (5, other + " " + two), (None, two), (None, two + " end"), (None, alone), (7, two + " tail"), (7, text(30, "e")), (8, one), (8, "few words"), (8, "few words"), (9, None), (9, "")]
    out = sorted(((str(r["doc_id"]), r["kept_text"], r["n_removed"]) for r in substring.drop_repeats(frame(spark, rows).repartition(3), most=most).collect()))
    # both null texts hold `two`; which of them is first goes by hash, the other one loses it
    first, second = sorted(r for r in out if r[0] == "None" and not r[1].startswith("c"))[:2]
    assert {first[1:], second[1:]} in ({(two, 0), ("end", 25)}, {("", 25), (two + " end", 0)})
    assert [r for r in out if r[0] == "None" and r[1].startswith("c")] == [("None", alone, 0)]
    assert [r for r in out if r[0] == "5"] == sorted([("5", one, 0), ("5", "", 30), ("5", other, 25)])
    assert [r[1:] for r in out if r[0] == "7"][-1] == ("tail", 25) or ("7", "tail", 25) in out
    assert ("8", "", 30) in out and out.count(("8", "few words", 0)) == 2 and out.count(("9", "", 0)) == 2
    assert [r for r in out if r[0] == "7" and r[1].startswith("e")][0][2] == 0
