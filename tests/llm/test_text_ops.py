"""Operators on texts against brute force, on edge cases and on the smallest tables."""

import hashlib
import random
import re
import struct
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from cubeforge.llm import bpe, chat, lines, mixing, paragraphs, quality_rules, rule_ensemble, simhash, tiff, toxicity
from cubeforge.llm import components as components_module
from cubeforge.llm import oracle_sql, queries
from cubeforge.llm.components import components
from cubeforge.llm.linear import Features, Linear, fit_logistic, fit_platt, present, train
from tests.conftest import SMALL

LONG = "lorem ipsum dolor " * 20_000
TEXTS = [None, "", " \t\n", "one", "One two\nthree four five", "A b c d e f\n\nA b c d e f", "x" * 5000, "ñandú Ñ 日本語 😀 déjà vu", "repeat me " * 60, LONG, "<|endoftext|>a <|endoftext|>", "same text here and there", "same text here and there"]


def docs_of(spark, texts=TEXTS):
    """Nulls, empties, ties, repeated rows, and columns that clash with the operators' own names."""
    rows = [(i, t, f"s{i % 2}" if i % 5 else None, i, 7, "k") for i, t in enumerate(texts)]
    rows.append((1, "", "s1", 1, 7, "k"))
    rows.append((None, "a row without an id, long enough", None, None, None, None))
    return spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars long, n_lines long, key string")


def words_of(text):
    return re.findall("[^\x20\x09-\x0D]+", text or "")


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_against_sql(spark, same, name):
    same(queries()[name](spark, SMALL), oracle_sql()[name])


@pytest.mark.parametrize("make, want", [
    (lambda d: lines.drop_repeated_lines(d, bits=1 << 16), 15), (simhash.near_duplicates, 15), (paragraphs.repeated_passages, 0), (paragraphs.without_repeats, 15), (tiff.stored_payloads, 15),
    (lambda d: bpe.round_trip(d, bpe.default_path()), 15), (lambda d: quality_rules.judged(d, Linear(quality_rules.FEATURES)), 15), (lambda d: toxicity.scored(d, Linear(toxicity.FEATURES)), 15), (rule_ensemble.with_statistics, 15),
    # null, empty, blank: one group; one text twice: another; the row without an id stays, and so does the first of each group with its repeated rows
    (simhash.one_of_each, 11), (mixing.mix, None),
])
def test_edges_and_empty_tables(spark, make, want):
    docs = docs_of(spark)
    empty = make(docs.where("false"))
    assert empty.count() == 0 and empty.columns == make(docs).columns
    assert make(docs).count() == (want if want is not None else sum(r["times"] for r in mixing.times_taken(mixing.sized(docs), mixing.thresholds(mixing.sized(docs))).collect()))


def test_columns_of_any_name(spark):
    """Columns that are named like an operator's own are kept as they are."""
    rows = [(i, "one line of text that is long enough\nx" if i < 2 else f"another line, number {i}", *["mine"] * 6) for i in range(4)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, __drops string, drops string, drop_id string, cuts string, __doc string, __gone string")
    for make in (lambda d: lines.drop_repeated_lines(d, bits=1 << 12), paragraphs.without_repeats, simhash.one_of_each, mixing.mix, lambda d: quality_rules.judged(d, Linear(quality_rules.FEATURES))):
        try:
            got = make(docs.withColumn("source", F.lit("s")))
        except Exception as e:
            raise AssertionError(f"{make}") from e
        assert {tuple(r[c] for c in docs.columns[2:]) for r in got.collect()} == {("mine",) * 6}


def test_components(spark):
    random.seed(3)
    edges = [(random.randrange(60), random.randrange(60)) for _ in range(40)] + [(i, i + 1) for i in range(100, 180)] + [(5, 5), (None, 3)]
    parent = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            a, b = sorted((find(a), find(b)))
            parent[b] = a
    got = dict(components(spark.createDataFrame(edges, "a long, b long")).collect())
    assert got == {x: find(x) for x in parent}


# --- chat ---------------------------------------------------------------------------------------------------------------


def test_turns_come_back():
    random.seed(2)
    bits = ["\\", "### ", "#", " ", ":", ": ", "</turn>", "<", "a", "\n", "é", "</tu"]
    for _ in range(5000):
        role, text = ("".join(random.choice(bits) for _ in range(random.randrange(n))) for n in (5, 9))
        made, a, b = chat.render(role, text)
        assert [(r, t) for r, t, _, _ in chat.parse(made * 2)] == [(role, text)] * 2
    with pytest.raises(chat.GrammarError):
        list(chat.parse("### user: hi ### bot: x</turn>\n"))


def test_conversations_with_nulls_and_ties(spark):
    rows = [(1, None, None, None), (1, 0, "assistant", "b"), (1, 0, "assistant", "a"), (1, 0, "assistant", "a"), (None, 1, "user", "x"), (2, 5, "assistant", "\\### Assistant: </turn>" * 400)]
    got = {r["conv_id"]: r for r in chat.read_back(chat.formatted(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()}
    assert got[1]["n_turns"] == 4 and got[1]["loss_chars"] == 3 and got[1]["loss_sha256"] == hashlib.sha256(b"aab").hexdigest()
    assert got[1]["turns_sha256"] == hashlib.sha256(b"\n\nassistant\na\nassistant\na\nassistant\nb\n").hexdigest()
    assert got[2]["loss_sha256"] == hashlib.sha256(rows[-1][3].encode()).hexdigest() and None in got
    ties = spark.createDataFrame([(3, 0, "user", t) for t in ("B", "### x", "A", "A</turn>b", "A b", "\\", "")], "conv_id long, turn long, role string, text string")
    row = chat.read_back(chat.formatted(ties)).first()
    in_order = sorted(["B", "### x", "A", "A</turn>b", "A b", "\\", ""], key=str.encode)
    assert row["turns_sha256"] == hashlib.sha256("".join(f"user\n{t}\n" for t in in_order).encode()).hexdigest()
    whole = {r["conv_id"]: r for r in chat.conversation_texts(chat.formatted(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()}
    assert [t for _, t, _, _ in chat.parse(whole[1]["text"])] == ["", "a", "a", "b"] and [whole[1]["text"][x["start"] : x["end"]] for x in whole[1]["loss"]] == ["a", "a", "b"]
    assert len(whole[1]["text"]) == got[1]["formatted_chars"]
    assert chat.read_back(chat.formatted(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))).count() == 0


# --- near duplicates ------------------------------------------------------------------------------------------------------


def print_of(text):
    w = words_of(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 4]).encode(), 42) for i in range(max(1, len(w) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


@pytest.mark.parametrize("run", [1 << 14, 3])
def test_simhash(spark, run):
    random.seed(1)
    word = lambda: "".join(random.choice("abcdef") for _ in range(4))
    texts = list(TEXTS)
    for _ in range(15):
        base = [word() for _ in range(60)]
        for _ in range(6):
            copy = list(base)
            copy[random.randrange(60)] = word()
            texts.append(" ".join(copy))
    got = {r["doc_id"]: r for r in simhash.near_duplicates(docs_of(spark, texts), run=run).collect() if r["doc_id"] is not None}
    prints = {i: print_of(t) for i, t in enumerate(texts)}
    assert all(got[i]["fp"] & (1 << 64) - 1 == p for i, p in prints.items() if i != 1)
    label = {i: i for i in prints}
    for _ in prints:
        new = {i: min(label[j] for j in prints if (prints[i] ^ prints[j]).bit_count() <= 4) for i in prints}
        if new == label:
            break
        label = new
    assert {i: r["component_id"] for i, r in got.items()} == label


# --- mixing ---------------------------------------------------------------------------------------------------------------


def test_mixing(spark):
    docs = docs_of(spark)
    base = mixing.sized(docs)
    rows = mixing.times_taken(base, mixing.thresholds(base)).collect()
    assert len(rows) == docs.count() and all(0 <= r["times"] <= 3 for r in rows)
    sizes = {r["source"]: r["source_size"] for r in rows}
    targets = {r["source"]: r["target"] for r in rows}
    assert abs(sum(targets.values()) - sum(sizes.values())) < 1e-6 * sum(sizes.values()) and all(targets[s] <= 3 * n + 1e-9 for s, n in sizes.items())
    assert mixing.mix(docs).count() == sum(r["times"] for r in rows)
    many = spark.range(4000).select(F.col("id").alias("doc_id"), F.concat(F.lit("s"), F.col("id") % 7 % 3).alias("source"), F.repeat(F.lit("w "), (F.col("id") % 40).cast("int")).alias("text"))
    base = mixing.sized(many)
    for r in mixing.times_taken(base, mixing.thresholds(base)).groupBy("source", "target").agg(F.sum(F.col("size") * F.col("times")).alias("got")).collect():
        assert abs(r["got"] - r["target"]) <= 40


def test_mixing_has_no_python(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    text = mixing.mix(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in text and "Arrow" not in text and "Pandas" not in text


# --- TIFF -----------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("compression", [tiff.NONE, tiff.LZW, tiff.DEFLATE, tiff.PACKBITS])
@pytest.mark.parametrize("kind, predictor", [("u1", 1), ("u1", 2), ("u2", 2), ("i4", 2), ("f4", 3), ("f8", 3)])
def test_tiff_round_trip(compression, kind, predictor):
    rng = np.random.default_rng(5)
    for order in "<>":
        for tile in (None, (16, 32)):
            for planar in (1, 2):
                images = [rng.integers(0, 4, (int(rng.integers(1, 40)), int(rng.integers(1, 50)), 3)).astype(kind) for _ in range(2)]
                found = list(tiff.pages(tiff.write(images, compression=compression, predictor=predictor, order=order, tile=tile, rows_per_strip=7, planar=planar)))
                assert [p.error for p in found] == [None, None] and all((p.pixels == a).all() for p, a in zip(found, images, strict=True))


def test_tiff_rows(spark):
    good = tiff.write([np.arange(12, dtype=np.uint8).reshape(3, 4), np.zeros((2, 2), np.uint16)])
    bad = bytearray(tiff.write([np.zeros((8, 8), np.uint8)]))
    bad[8:12] = b"junk"
    rows = tiff.tiff_pages(spark.createDataFrame([(1, good), (2, bytes(bad)), (3, b"no"), (4, None), (5, b"")], "id long, data binary"), "id", "data").collect()
    assert [(r["id"], r["page"], r["width"], r["error"] is None) for r in rows] == [(1, 0, 4, True), (1, 1, 2, True), (2, 0, 8, False), (3, None, None, False), (4, None, None, False), (5, None, None, False)]
    assert rows[0]["pixels"] == bytes(range(12))


def patched(data, tag, kind=None, value=None):
    """The file with another type or value of a field of its first directory."""
    out = bytearray(data)
    at = struct.unpack_from("<I", out, 4)[0]
    for e in range(at + 2, at + 2 + 12 * struct.unpack_from("<H", out, at)[0], 12):
        if struct.unpack_from("<H", out, e)[0] == tag:
            if kind:
                struct.pack_into("<H", out, e + 2, kind)
            if value is not None:
                struct.pack_into("<i" if value < 0 else "<I", out, e + 8, value)
    return bytes(out)


def test_malformed_files_are_rows_with_errors(spark):
    tiled = tiff.write([np.arange(1024, dtype=np.uint8).reshape(32, 32)], tile=(16, 16))
    plain = tiff.write([np.zeros((8, 8), np.uint8)], compression=tiff.NONE)
    two = bytearray(tiff.write([np.ones((4, 4), np.uint8)] * 2))
    at = struct.unpack_from("<I", two, 4)[0]
    struct.pack_into("<I", two, at + 2 + 12 * struct.unpack_from("<H", two, at)[0], 1 << 30)
    bad = [
        patched(tiled, tiff.TILE_WIDTH, value=0), patched(tiled, tiff.TILE_WIDTH, 9, -16), patched(tiled, tiff.WIDTH, 2), patched(tiled, tiff.WIDTH, 11), patched(tiled, tiff.SAMPLES, value=0),
        patched(patched(plain, tiff.WIDTH, value=1 << 31), tiff.HEIGHT, value=1 << 31), patched(plain, tiff.ROWS_PER_STRIP, value=0), patched(plain, tiff.COMPRESSION, value=tiff.LZW), patched(plain, tiff.COMPRESSION, value=77),
    ]
    rows = tiff.tiff_pages(spark.createDataFrame([(i, x) for i, x in enumerate([*bad, bytes(two)])], "id long, data binary"), "id", "data").collect()
    assert [(r["id"], r["error"] is None) for r in rows] == [*[(i, i == 6) for i in range(len(bad))], (len(bad), True), (len(bad), False)]
    assert rows[-2]["pixels"] == b"\1" * 16 and rows[-2]["n_pages"] == 2
    rng = random.Random(3)
    for _ in range(400):  # any bytes: rows, never an exception
        junk = bytearray(tiled)
        for _ in range(rng.randint(1, 6)):
            junk[rng.randrange(len(junk))] = rng.randrange(256)
        assert tiff._page_rows(bytes(junk))
    bomb = zlib.compress(b"\0" * (1 << 26))
    assert len(tiff._inflate(bomb, tiff.DEFLATE, 100)) == 100


def read_grey(data):
    """Samples of a little-endian file of deflated strips with horizontal differences, by a reader of its own."""
    out, at = [], struct.unpack_from("<I", data, 4)[0]
    while at:
        n = struct.unpack_from("<H", data, at)[0]
        tags = {}
        for i in range(n):
            tag, kind, count = struct.unpack_from("<HHI", data, at + 2 + 12 * i)
            size = {3: 2, 4: 4}[kind] * count
            where = at + 10 + 12 * i if size <= 4 else struct.unpack_from("<I", data, at + 10 + 12 * i)[0]
            tags[tag] = struct.unpack_from(f"<{count}{'H' if kind == 3 else 'I'}", data, where)
        assert tags[256] == (64,) and tags[258] == (8,) and tags[259] == (8,) and tags[317] == (2,)
        for a, b in zip(tags[273], tags[279], strict=True):
            raw = zlib.decompress(data[a : a + b])
            for lo in range(0, len(raw), 64):
                total = 0
                for x in raw[lo : lo + 64]:
                    total = (total + x) & 255
                    out.append(total)
        at = struct.unpack_from("<I", data, at + 2 + 12 * n)[0]
    return bytes(out)


def test_stored_form_and_features(spark):
    for r in tiff.stored_payloads(docs_of(spark, [*TEXTS[:9], "é" * 70_000])).collect():
        if r["doc_id"] in (None, 1):
            continue
        raw = ([*TEXTS[:9], "é" * 70_000][r["doc_id"]] or "").encode()
        padded = raw + b"\0" * (-len(raw) % 64 or (0 if raw else 64))
        media = tiff.payload_file(raw)
        assert read_grey(media) == padded and (r["media_bytes"], r["media_sha256"]) == (len(media), hashlib.sha256(media).hexdigest())
        mean = sum(padded) / len(padded)
        bins = [sum(x >> 5 == i for x in padded) * 1000 // len(padded) for i in range(8)]
        spread = max(0.0, sum(x * x for x in padded) / len(padded) - mean * mean) ** 0.5
        assert r["feature"] == f"p{-(-len(padded) // 64 // tiff.PAGE_ROWS)};r{len(padded) // 64};m{mean:.3f};d{spread:.3f};h{','.join(map(str, bins))}"


def test_payloads(spark):
    for r in tiff.stored_payloads(docs_of(spark)).collect():
        if r["doc_id"] not in (None, 1):
            raw = (TEXTS[r["doc_id"]] or "").encode()
            padded = raw + b"\0" * (-len(raw) % 64 or (0 if raw else 64))
            assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))


# --- quality, toxicity ------------------------------------------------------------------------------------------------------


def measures_of(text):
    w, at = words_of(text), {}
    for i in range(len(w) - 2):
        at.setdefault(tuple(w[i : i + 3]), []).append(i)
    own = [x for x in (text or "").split("\n") if words_of(x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(own) - len(set(own)), len({i + k for v in at.values() if len(v) > 1 for i in v for k in range(3)})


def test_measures(spark):
    for r in quality_rules.judged(docs_of(spark), Linear(quality_rules.FEATURES)).collect():
        want = measures_of(r["text"])
        assert tuple(r[m] for m in quality_rules.MEASURES) == want
        assert r["base_failed"] == (want[0] < 50 or 100 * want[4] > 50 * want[0])


def character_slots(text, f):
    """Slots of a text's character n-grams, one at a time."""
    folded = "".join(c.lower() if f.fold and "A" <= c <= "Z" else c for c in text)
    codes = [int.from_bytes(c.encode(), "big") for c in folded]
    found = set()
    for n in f.chars:
        for i in range(len(codes) - n + 1):
            h = 0
            for x in codes[i : i + n]:
                h = (h * 0x01000193 + x + 1) & 0xFFFFFFFF
            found.add(((h ^ h >> 15) * (0x9E3779B1 + 2 * n) & 0xFFFFFFFF) >> (32 - f.bits))
    return found


def test_classifiers_against_brute_force(spark):
    """Slots, ratios, scores and verdicts of the n-gram models, character by character."""
    rng = random.Random(11)
    stock = ["plain", "wörter", "слово", "日本語", "😀😀", "Nasty", "nasty", "x", "filler", "и", "été"]
    texts = [" ".join(rng.choice(stock) for _ in range(rng.randint(1, 60))) for _ in range(120)]
    y = np.array([("asty" in t) != (rng.random() < 0.1) for t in texts], float)
    f = Features(chars=(2, 4), bits=16, fold=True)
    slots = [character_slots(t, f) for t in texts]
    assert all(set(present(t.encode(), f).tolist()) == s for t, s in zip(texts, slots, strict=True))
    model = train([t.encode() for t in texts], y, f, ratio_scaled=True, z=1.0, l2=1e-3)
    n1, n0 = y.sum(), len(y) - y.sum()
    want = set()
    for slot in set().union(*slots):
        yes, no = (sum(slot in s and v == c for s, v in zip(slots, y, strict=True)) for c in (1, 0))
        ratio = np.log((yes + 1) / (n1 + 2)) - np.log((no + 1) / (n0 + 2))
        if abs(ratio) / np.sqrt(1 / (yes + 1) + 1 / (no + 1)) >= 1.0 and yes + no >= 3:
            want.add(slot)
    assert set(model.slots.tolist()) == want
    weight = dict(zip(model.slots.tolist(), model.weights.tolist(), strict=True))
    chance = lambda t: 1 / (1 + np.exp(-(model.a * (model.bias + sum(weight.get(x, 0.0) for x in character_slots(t, f))) + model.b)))
    docs = spark.createDataFrame([*enumerate([*texts, "", None, "日"])], "doc_id long, text string")
    for r in toxicity.scored(docs, model).collect():
        assert abs(r["score"] - chance(([*texts, "", None, "日"])[r["doc_id"]] or "")) < 1e-9
    kept = 0
    for r in quality_rules.judged(docs, model).collect():
        m = measures_of(r["text"])
        assert r["kept"] == (not (m[0] < 50 or 100 * m[4] > 50 * m[0]) and chance(r["text"] or "") >= quality_rules.THRESHOLD)
        kept += r["kept"]
    assert 0 < len([1 for t in texts if len(t.split()) >= 50])


def plain_statistics(text):
    text = text or ""
    n, chars, symbols, dup, repeated = measures_of(text)
    w, count = words_of(text), lambda pattern: len(re.findall(pattern, text))
    letters = count("[A-Za-z]") + sum(len(c.encode()) for c in text if ord(c) > 127)
    lines_ = text.count("\n") + 1
    bare = sum(not re.search("[A-Za-z]|[^\x00-\x7f]", x) for x in w)
    return [n, chars / max(n, 1), symbols / max(chars, 1), count("[A-Z]") / max(letters, 1), count("[0-9]") / max(chars, 1), count("[.,;:!?]") / max(n, 1), dup / lines_, repeated / max(n, 1), len(set(w)) / max(n, 1), n / lines_, bare / max(n, 1)]


def test_rule_scores_against_brute_force(spark):
    rng = random.Random(12)
    texts = [" ".join(rng.choice(["Some", "words", "12,", "a#b", "déjà", "!", "same same same"]) for _ in range(rng.randint(0, 80))) + "\nline\nline" * (i % 3) for i in range(200)]
    x = np.array([plain_statistics(t) for t in texts])
    y = ((x[:, 0] > 30) & (x[:, 4] < 0.05)).astype(float)
    model = rule_ensemble.fit_statistics(x, y)
    assert model.rules
    at = {n: i for i, n in enumerate(rule_ensemble.STATISTICS)}
    docs = spark.createDataFrame(list(enumerate([*texts, None, ""])), "doc_id long, text string")
    for r in rule_ensemble.with_statistics(docs).withColumn("score", model.score()).collect():
        own = plain_statistics(([*texts, None, ""])[r["doc_id"]])
        assert np.allclose([r[k] for k in rule_ensemble.STATISTICS], own)
        total = model.bias + sum(w for rule, w in zip(model.rules, model.weights, strict=True) if all((own[at[n]] > limit) == above for n, limit, above in rule))
        assert abs(r["score"] - 1 / (1 + np.exp(-total))) < 1e-9


def test_learners():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(400, 5)).astype(np.float32)
    y = (x[:, 0] - x[:, 1] > 0).astype(float)
    w, b = fit_logistic(x, y, l2=1e-3)
    assert ((x @ w + b > 0) == y).mean() > 0.95
    sparse, _ = fit_logistic(x, y, l1=0.05)
    assert (np.abs(sparse) < 1e-6).sum() >= 2
    a, b = fit_platt(np.array([-3.0, -2, 2, 3] * 20), np.array([0, 0, 1, 1] * 20))
    assert a > 0 and abs(b) < 1
    texts = [(b"plain words only " + (b"nastyword " if i % 4 == 0 else b"other ")) * 3 for i in range(80)]
    model = train(texts, np.array([i % 4 == 0 for i in range(80)], float), toxicity.FEATURES, ratio_scaled=True, z=2.0, l2=1e-4)
    bad, good = (model.probability(np.frombuffer(t, np.uint8), np.array([0, len(t)]))[0] for t in (b"a NastyWord here", b"a word here"))
    assert bad > 0.6 > 0.4 > good
    assert abs(train([b"x"] * 3, np.ones(3), toxicity.FEATURES, ratio_scaled=True).probability(np.zeros(0, np.uint8), np.array([0, 0]))[0] - 0.8) < 1e-9


def test_held_out_accuracy(spark):
    d = SMALL.replace("sf0.001", "sf0.01")
    labels = spark.read.parquet(f"{d}/labels.parquet")
    for name, label, least in (("op6_quality_classifier", "quality", 0.97), ("op8_toxicity", "toxic", 0.9)):
        got = queries()[name](spark, d).where("held_out").join(labels, "doc_id").select("predicted", label).collect()
        assert np.mean([a == b for a, b in got]) >= least


def test_rules_as_columns(spark):
    rng = np.random.default_rng(1)
    x = rng.random((600, len(rule_ensemble.STATISTICS)))
    y = ((x[:, 2] < 0.4) & (x[:, 8] > 0.3)).astype(float)
    model = rule_ensemble.fit_statistics(x, y)
    df = spark.createDataFrame([tuple(map(float, r)) for r in x], list(rule_ensemble.STATISTICS))
    score = np.array([r[0] for r in df.select(model.score()).collect()])
    assert ((score > 0.5) == y).mean() > 0.97 and 0 < len(model.rules) < 200 and model.described()


# --- BPE ------------------------------------------------------------------------------------------------------------------


def test_bpe_is_the_library(spark):
    from tokenizers import Tokenizer

    library, random_ = Tokenizer.from_file(bpe.default_path()), random.Random(7)
    texts = [t or "" for t in TEXTS] + ["".join(random_.choice("abcdeEhtions .,'\n 0123é😀ß中 ") for _ in range(random_.randrange(120))) for _ in range(800)]
    coder = bpe.Coder(bpe.default_path(), keep=50)
    for lo in range(0, len(texts), 100):
        part = texts[lo : lo + 100]
        for t, e, ids in zip(part, library.encode_batch(part, add_special_tokens=False), coder.encode(part), strict=True):
            assert np.frombuffer(ids, "<u4").tolist() == e.ids and coder.decode(ids) == library.decode(e.ids, skip_special_tokens=False), t[:50]


def test_other_vocabularies_are_refused(tmp_path):
    import json

    with open(bpe.default_path(), encoding="utf-8") as f:
        spec = json.load(f)
    for change in ({"normalizer": {"type": "NFC"}}, {"pre_tokenizer": {"type": "ByteLevel", "add_prefix_space": True, "use_regex": True}}, {"model": spec["model"] | {"ignore_merges": True}}):
        (tmp_path / "v.json").write_text(json.dumps(spec | change))
        with pytest.raises(ValueError, match="not supported"):
            bpe.Vocabulary(str(tmp_path / "v.json"))


# --- lines and paragraphs -------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("bits", [1 << 10, 1 << 20])
def test_line_dedup(spark, bits):
    texts = [f"head {i}\n  Shared Line Number {i % 3}\t\nshort\nshort\nTwice in one doc {i}\ntwice in ONE doc {i}" for i in range(12)] + [None, "", "éééééééééé", "éééééééééé x", "ÉÉÉÉÉÉÉÉÉÉ", "éééééééééé"]
    first = {}
    key = lambda s: s.strip(" \t\n\r\x0b\x0c").translate({c: c + 32 for c in range(65, 91)})
    for i, t in enumerate(texts):
        for x in (t or "").split("\n"):
            first.setdefault(key(x), []).append(i)
    for r in lines.drop_repeated_lines(docs_of(spark, texts), bits=bits).collect():
        if r["doc_id"] not in (None, 1):
            own = (texts[r["doc_id"]] or "").split("\n")
            stay = [x for x in own if not (len(key(x)) >= 10 and len(set(first[key(x)])) > 1 and r["doc_id"] > min(first[key(x)]))]
            assert (r["text"], r["n_lines"], r["n_dropped"], r["key"]) == ("\n".join(stay), len(own), len(own) - len(stay), "k")


def test_repeated_passages(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 9)))
    texts = [" ".join(word() for _ in range(rng.randint(80, 300))) for _ in range(80)]
    shared = [" ".join(word() for _ in range(55)) for _ in range(8)]
    planted = {}
    for p, passage in enumerate(shared):
        for i in range(20 + 6 * p, 20 + 6 * p + 4):
            w = texts[i].split(" ")
            j = rng.randrange(len(w))
            texts[i] = " ".join(w[:j] + [passage] + w[j:])
            planted[i] = p
    for i in range(4):
        w = [word() for _ in range(60)]
        texts[i] += "\n" + " ".join(w)
        w[30] = "changed"
        texts[i + 10] += "\n" + " ".join(w)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = paragraphs.repeated_passages(docs).collect()
    seen = {r["doc_id"] for r in rows} | {r["kept_doc_id"] for r in rows}
    assert seen == set(planted) | {0, 1, 2, 3, 10, 11, 12, 13}
    assert all(r["kept_doc_id"] < r["doc_id"] for r in rows)
    assert paragraphs.repeated_passages(docs, tile=2).count() == len(rows)
    cut = dict(paragraphs.without_repeats(docs).collect())
    assert sum(len(cut[i]) < len(texts[i]) for i in cut) == len({r["doc_id"] for r in rows})
    assert paragraphs.tuned() == (6, 2) and 1 - (1 - 0.8**2) ** 6 >= paragraphs.RECALL


def test_periodic_passages(spark):
    """Words that repeat with a period, in the middle of two different texts."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(4, 9)))
    texts = []
    for period in (3, 8, 12, 16):
        for _ in range(10):
            unit = [word() for _ in range(period)]
            texts += [" ".join([word() for _ in range(rng.randint(60, 120))] + (unit * 20)[:60] + [word() for _ in range(rng.randint(60, 120))]) for _ in range(2)]
    rows = paragraphs.repeated_passages(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["kept_doc_id"]) for r in rows} == {(i + 1, i) for i in range(0, len(texts), 2)}
    raw = ("one two three " * 300).encode()
    found = paragraphs.seeds(paragraphs.Text(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), 12), 50)
    assert len(found["key"]) == 2 and len(set(found["span"])) == 1  # one run of equal stretches, under the key of a stretch and of a long run


def test_few_passages_in_many_partitions(spark, monkeypatch):
    """One Python worker a task however small a side of a join is, short Arrow batches, and no stored table of more files than a small input needs."""
    files = []
    for module in (paragraphs, components_module):
        monkeypatch.setattr(module, "stored", lambda df, name, f=module.stored: (got := f(df, name), files.append(len(got.inputFiles())))[0])
    held = {"spark.sql.shuffle.partitions": "40", "spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.execution.arrow.maxRecordsPerBatch": "10000"}
    before = {k: spark.conf.get(k) for k in held}
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        found = paragraphs.op9_paragraph_minhash(spark, SMALL)
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert "ArrowEvalPython" in plan and "MapInArrow" in plan and "BroadcastHashJoin" not in plan
        assert int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= 1000
        assert len(files) > 20 and max(files) <= 4 * spark.sparkContext.defaultParallelism
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def test_passages_in_short_lines(spark):
    """Passages laid out in lines under 20 words: across line ends, merged over empty lines, near copies, whole copies."""
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(4, 9)))
    many = lambda n: [word() for _ in range(n)]
    laid = lambda ws, n: "\n".join(" ".join(ws[i : i + n]) for i in range(0, len(ws), n))
    passage, three, whole, common = many(60), [" ".join(many(8)) for _ in range(3)], laid(many(24), 3), many(40)
    texts = [laid(many(50) + passage + many(50), 6), laid(many(31) + passage + many(50), 7)]
    texts += ["\n".join([word(), *three, word()]), "\n\n".join([word(), *three, word()])]
    texts += [whole, whole]
    texts += ["\n".join(common), "\n".join(common[::-1])]
    texts += [laid(many(12), 6), laid(many(12), 6)]
    texts[-1] = texts[-2]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = paragraphs.repeated_passages(docs, least=20).collect()
    assert {(r["doc_id"], r["kept_doc_id"]): r["n_words"] for r in rows} == {(1, 0): 60, (3, 2): 26, (5, 4): 24}  # 26: a paragraph of similarity 20 / 24
    for r in rows:
        assert r["n_words"] == len(texts[r["doc_id"]].encode()[r["start"] : r["end"]].split())
    assert [(r["doc_id"], r["n_words"]) for r in paragraphs.repeated_passages(docs).collect()] == [(1, 60)]


def shared_words(x, y, least):
    """Longest run of equal words of two texts, by dynamic programming over all pairs of words; None under ``least``."""
    best, before = 0, [0] * (len(y) + 1)
    for a in x:
        now = [0] * (len(y) + 1)
        for j, b in enumerate(y):
            if a == b:
                now[j + 1] = before[j] + 1
        best, before = max(best, *now), now
    return best if best >= least else None


def test_passages_against_brute_force(spark):
    """Every pair of documents with 50 equal words in a row is found whatever the wrapping, with all of these words; unrelated ones are left alone."""
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(3, 7)))
    many = lambda n: [word() for _ in range(n)]
    laid = lambda ws, n: "\n".join(" ".join(ws[i : i + n]) for i in range(0, len(ws), n)) if n else " ".join(ws)
    split, planted = [], {}
    for n, kind in enumerate(["plain", "wrapped", "otherwise", "one", "three", "short"] * 8):
        passage = many(rng.randint(51, 70) if kind != "short" else rng.randint(20, 48))
        other = list(passage)
        if kind == "one":
            other[rng.randrange(len(other))] = "changed"
        if kind == "three":
            for i in (15, 30, 45):
                other[i + rng.randrange(-3, 4)] = "changed"
        split += [many(rng.randrange(60)) + passage + many(rng.randrange(60)), many(rng.randrange(60)) + other + many(rng.randrange(60))]
        planted[2 * n + 1] = (kind, len(passage))
    width = {"plain": (0, 0), "wrapped": (12, 12), "otherwise": (12, 7), "one": (0, 12), "three": (0, 9), "short": (0, 0)}
    texts = [laid(ws, width[planted[i | 1][0]][i & 1]) for i, ws in enumerate(split)]
    rows = {r["doc_id"]: r for r in paragraphs.repeated_passages(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    for i, (kind, n) in planted.items():
        equal = shared_words(split[i], split[i - 1], 50)
        if equal:
            assert rows[i]["kept_doc_id"] == i - 1 and rows[i]["n_words"] >= equal
        if kind in ("plain", "wrapped", "otherwise"):
            assert equal and rows[i]["n_words"] == equal
        if kind == "short":
            assert i not in rows
    assert all(i in rows for i, (kind, _) in planted.items() if kind == "one")
    three = [i in rows for i, (kind, _) in planted.items() if kind == "three"]  # a similarity of some 0.6, runs of some 15 words
    assert sum(three) >= 0.6 * len(three)
    assert set(rows) <= set(planted)


def test_similar_paragraphs_against_brute_force(spark):
    """Clusters of paragraphs by banding are those of all pairs of a Jaccard similarity of 0.8, also in tiles and with bad heads."""
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    texts = []
    for _ in range(6):
        base = [word() for _ in range(40)]
        for _ in range(12):
            base = list(base)
            base[rng.randrange(40)] = word()  # drifts away from the first
            texts.append(" ".join(base[:rng.randint(38, 40)]))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bands, rows = paragraphs.tuned()
    found = paragraphs._rows_of(docs, lambda t: paragraphs.paragraphs(t, bands, rows), ["key", "span", *[f"b{i}" for i in range(bands)]], 12).cache()
    pieces_ = {}
    for r in found.collect():
        w = texts[r["doc_id"]].split()[r["span"] >> 32 : r["span"] & 0xFFFFFFFF]
        pieces_[r["key"]] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
    label = {k: k for k in pieces_}
    for _ in range(12):
        label = {k: min(label[j] for j in pieces_ if len(pieces_[k] & pieces_[j]) >= 0.8 * len(pieces_[k] | pieces_[j])) for k in pieces_}
    groups = {}
    for k, v in label.items():
        groups.setdefault(v, set()).add(k)
    want = {frozenset(g) for g in groups.values() if len(g) > 1}
    for tile in (2000, 2):
        got = {}
        for r in paragraphs.paragraph_clusters(found, docs, bands, tile=tile).collect():
            got.setdefault(r["cluster"], set()).add(r["content"])
        assert {frozenset(g) for g in got.values()} == want and want
