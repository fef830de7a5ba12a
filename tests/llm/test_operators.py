"""Each operator against a plain version of itself, an exact round trip, or held-out truth."""

from __future__ import annotations

import collections
import hashlib
import html
import random
import re
import zlib

import numpy as np
import pytest
import sentencepiece
import xxhash
from pyspark.sql import functions as F

from tightgraph.llm import divergence, langid, media, mixing, ordinal, pieces, pii, queries, rollups, simhash, sitetree

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").cache()


@pytest.fixture(scope="module")
def texts(docs):
    return {r.doc_id: r.text for r in docs.collect()}


def test_simhash_against_all_pairs(spark, docs, texts):
    def code(text):
        words = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text))
        grams = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] or ([" ".join(words)] if words else [])
        hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    got = {r.doc_id: r for r in queries.op1_simhash_near_dedup(spark, SF).collect()}
    want = {k: code(t) for k, t in texts.items()}
    assert {k: r.fingerprint for k, r in got.items()} == {k: f"{c:016x}" for k, c in want.items()}
    root = {k: k for k in want}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    ids = sorted(want)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if (want[a] ^ want[b]).bit_count() <= 3:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    assert {k: r.component_id for k, r in got.items()} == {k: find(k) for k in ids}


def test_crowded_buckets_are_dealt_again(spark):
    rng = random.Random(4)
    base = rng.getrandbits(64)
    codes = {base} | {base ^ (1 << a) ^ (1 << b) for a in range(0, 64, 3) for b in range(1, 64, 7)} | {rng.getrandbits(64) for _ in range(50)}
    frame = spark.createDataFrame([(c - (1 << 64) if c >> 63 else c,) for c in codes], "code long")
    links = [sorted(map(tuple, simhash.star_components(simhash.code_links(frame, 3, limit)).collect())) for limit in (10_000, 4)]
    assert links[0] == links[1] and len(links[0]) > 100


def test_gray_index_finds_all_pairs():
    rng = np.random.default_rng(1)
    codes = np.unique(rng.integers(0, 1 << 20, 600).astype(np.uint64))
    bucket = rng.integers(0, 3, len(codes))
    index = simhash.GrayIndex(bucket, codes, fan=4)
    found = {tuple(sorted((int(index.codes[a]), int(index.codes[b])))) for x, y in index.pairs(3) for a, b in zip(x, y)}
    want = {(int(codes[a]), int(codes[b])) for a in range(len(codes)) for b in range(a + 1, len(codes)) if bucket[a] == bucket[b] and int(codes[a] ^ codes[b]).bit_count() <= 3}
    assert found == want


class _Bits:
    def __init__(self):
        self.bits = []

    def put(self, value, size):
        self.bits += [value >> k & 1 for k in range(size - 1, -1, -1)]

    def data(self):
        self.bits += [1] * (-len(self.bits) % 8)
        return bytes(int("".join(map(str, self.bits[k : k + 8])), 2) for k in range(0, len(self.bits), 8)).replace(b"\xff", b"\xff\0")


def _jpeg(blocks, width, height, parts, restart, order):
    """Plain writer: blocks in coding order as (part, 64 zigzag values); 4-bit DC and 9-bit AC codes."""
    segment = lambda kind, body: bytes([0xFF, kind]) + (len(body) + 2).to_bytes(2, "big") + body
    dc = bytes([0, 0, 0, 12] + [0] * 12) + bytes(range(12))
    symbols = [0x00, 0xF0] + [r << 4 | s for r in range(16) for s in range(1, 11)]
    ac = bytes([0] * 8 + [len(symbols)] + [0] * 7) + bytes(symbols)
    head = b"\xff\xd8" + segment(0xDB, b"\0" + bytes([2] * 64))
    head += segment(0xC0, b"\x08" + height.to_bytes(2, "big") + width.to_bytes(2, "big") + bytes([len(parts)]) + b"".join(bytes([k + 1, h << 4 | v, 0]) for k, (h, v) in enumerate(parts)))
    head += segment(0xC4, b"\x00" + dc) + segment(0xC4, b"\x10" + ac) + segment(0xDD, restart.to_bytes(2, "big"))
    head += segment(0xDA, bytes([len(parts)]) + b"".join(bytes([k + 1, 0]) for k in range(len(parts))) + b"\0\x3f\0")
    out, bits, before = head, _Bits(), [0] * len(parts)
    per_mcu = len(order)

    def number(v):
        size = abs(v).bit_length()
        return size, v if v > 0 else v + (1 << size) - 1

    for k, (part, values) in enumerate(blocks):
        if restart and k and k % (restart * per_mcu) == 0:
            out += bits.data() + bytes([0xFF, 0xD0 + (k // (restart * per_mcu) - 1) % 8])
            bits, before = _Bits(), [0] * len(parts)
        size, extra = number(values[0] - before[part])
        before[part] = values[0]
        bits.put(size, 4)
        bits.put(extra, size)
        run = 0
        last = max([j for j in range(1, 64) if values[j]], default=0)
        for j in range(1, last + 1):
            if not values[j]:
                run += 1
                continue
            while run > 15:
                bits.put(symbols.index(0xF0), 9)
                run -= 16
            size, extra = number(values[j])
            bits.put(symbols.index(run << 4 | size), 9)
            bits.put(extra, size)
            run = 0
        if last < 63:
            bits.put(0, 9)
    return out + bits.data() + b"\xff\xd9"


@pytest.mark.parametrize("parts,restart", [([(1, 1)], 0), ([(1, 1)], 2), ([(2, 2), (1, 1), (1, 1)], 0), ([(2, 1), (1, 1), (1, 1)], 3)])
def test_jpeg_of_another_writer(parts, restart):
    rng = random.Random(2)
    width, height = 53, 37
    hmax, vmax = max(h for h, _ in parts), max(v for _, v in parts)
    across, down = -(-width // (8 * hmax)), -(-height // (8 * vmax))
    order = [(k, x, y) for k, (h, v) in enumerate(parts) for y in range(v) for x in range(h)]
    blocks, plane = [], {}
    for m in range(across * down):
        for k, x, y in order:
            values = [rng.randint(-300, 300)] + [rng.choice([0, 0, 0, 0, rng.randint(-80, 80)]) for _ in range(63)]
            blocks.append((k, values))
            if k == 0:
                h, v = parts[0]
                plane[m // across * v + y, m % across * h + x] = values[0]
    raw = _jpeg(blocks, width, height, parts, restart, order)
    image = media.parse(raw)
    (decoded,) = media.decode_scans([image])
    assert [b.tolist() for b in decoded[0]] == [v for _, v in blocks]
    thumb = media.thumbnail(image, decoded)
    assert thumb.shape == (-(-height // 8), -(-width // 8))
    for (y, x), value in plane.items():
        if y < thumb.shape[0] and x < thumb.shape[1]:
            assert thumb[y, x] == min(255, max(0, round(value * 2 / 8 + 128)))


def test_media_foreign_bytes(spark):
    """Whatever the bytes are, a row comes back, with an error or with a picture."""
    rng = np.random.default_rng(5)
    good = media.pack_bytes(bytes(rng.integers(0, 256, 300, dtype=np.uint8)))
    frame = good.index(b"\xff\xc0")
    bad = [good[: frame + 11] + b"\x00" + good[frame + 12 :], good.replace(b"packed bytes 300", b"packed bytes xx!"), good.replace(b"packed bytes 300", b"packed bytes 99x"), b"", b"\xff\xd8", b"\xff\xd8\xff\xda\0\2"]
    lying = good.replace(b"packed bytes 300", b"packed bytes 9" + b"9" * 2)
    for _ in range(300):
        raw = bytearray(good)
        for at in rng.integers(0, len(raw) if rng.random() < 0.5 else 90, rng.integers(1, 5)):
            raw[at] = rng.integers(0, 256)
        bad.append(bytes(raw[: rng.integers(1, len(raw) + 1)] if rng.random() < 0.3 else raw))
    got = media.analyse(spark.createDataFrame([*enumerate([*bad, lying, good]), (-1, None)], "doc_id long, media binary")).collect()
    rows = {r.doc_id: r for r in got}
    assert len(rows) == len(bad) + 3 and rows[0].error and rows[-1].media_bytes is None
    assert all((r.error is None) != (r.width is None) for k, r in rows.items() if k >= 0)
    assert rows[1].n_bytes is None and rows[1].error is None and rows[len(bad)].n_bytes is None and rows[len(bad) + 1].n_bytes == 300


def test_media_round_trip_and_broken_bytes(spark, texts):
    for r in queries.op2_media_columns(spark, SF).collect():
        raw = texts[r.doc_id].encode()
        padded = raw + bytes(-len(raw) % 64 or (0 if raw else 64))
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))
    good = media.pack_bytes(bytes(range(256)) * 3)
    bad = spark.createDataFrame([(1, good), (2, good[:-90]), (3, b"GIF89a"), (4, None), (5, b"")], "doc_id long, media binary")
    got = {r.doc_id: r for r in media.analyse(bad).collect()}
    assert got[1].error is None and got[1].n_bytes == 768 and got[4].media_bytes is None
    assert all(got[k].error and got[k].width is None for k in (2, 3, 5))


def test_ordinal_recovers_grades(spark):
    rng = random.Random(1)
    rows = []
    for k in range(900):
        grade = k % 3
        words = [rng.choice(["bad", "poor", "awful"] if rng.random() > grade / 2 else ["fine", "good", "great"]) for _ in range(30)] + [rng.choice("abcdefgh") for _ in range(20)]
        rows.append((k, " ".join(words), grade))
    frame = spark.createDataFrame(rows, "doc_id long, text string, grade int")
    model = ordinal.fit(frame.drop("grade"), frame.where("doc_id < 600").select("doc_id", "grade"))
    assert (np.diff(model.thresholds) > 0).all()
    got = {r.doc_id: r for r in ordinal.score(frame.where("doc_id >= 600"), model, 2).collect()}
    truth = np.array([rows[k][2] for k in sorted(got)])
    expected = np.array([got[k].expected_grade for k in sorted(got)])
    assert (np.rint(expected) == truth).mean() > 0.85
    assert all(0 <= r.tail_probability <= 1 for r in got.values())


def test_quality_labels_held_out(spark):
    docs, rated = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), queries.grades(spark, "/root/testdata/sf0.01")
    model = ordinal.fit(docs, rated.where("doc_id % 3 <> 0"))
    got = ordinal.score(docs.join(rated, "doc_id").where("doc_id % 3 = 0"), model, 1, keep=("doc_id", "grade")).toPandas()
    good, poor = got[got.grade == 2].expected_grade, got[got.grade < 2].expected_grade
    assert np.mean([(good > p).mean() for p in poor]) > 0.8


def _best(model, text):
    """Plain search over all segmentations of one unit."""
    score = [0.0] + [-np.inf] * len(text)
    for end in range(1, len(text) + 1):
        for begin in range(max(0, end - 16), end):
            k = model.lookup.get(text[begin:end], -1)
            if k >= 0 or end - begin == 1:
                score[end] = max(score[end], score[begin] + (model.scores[k] if k >= 0 else model.unknown_score))
    return score[-1]


def test_pieces_are_best_and_exact(texts):
    raw = open(pieces.DEFAULT_MODEL, "rb").read()
    model = pieces.PieceModel.load(raw)
    encoder = pieces.Encoder(model)
    sample = [*list(texts.values())[:60], "", " ", "  two  blanks ", "日本語 🎉\n\tx", "z" * 400]
    coded = encoder.encode(sample)
    assert [encoder.decode(c) for c in coded] == sample
    public = sentencepiece.SentencePieceProcessor(model_proto=raw)
    assert all(public.decode(list(c)) == t for c, t in zip(coded, sample) if t.strip() == t)
    for unit in sorted({u for t in sample[:20] for u in encoder._units(t)}):
        ids = np.frombuffer(encoder.known[unit], np.int32).tolist()
        if all(model.kinds[k] == 1 for k in ids):
            assert sum(model.scores[k] for k in ids) == pytest.approx(_best(model, unit))
            assert "".join(model.pieces[k] for k in ids) == unit
    long = "▁" + "ab" * 80
    assert pieces._solve_long(model, long) == pieces.viterbi(model, [long])[0]


def test_long_units_do_not_change_ids(texts):
    with open(pieces.DEFAULT_MODEL, "rb") as file:
        model = pieces.PieceModel.load(file.read())
    sample = [*list(texts.values())[:20], "abc" * 300, "\u00fc" * 500]
    assert [list(x) for x in pieces.Encoder(model, long_unit=4).encode(sample)] == [list(x) for x in pieces.Encoder(model, long_unit=10_000).encode(sample)]


def test_merges_are_the_public_ids(texts):
    raw = open(pieces.DEFAULT_MODEL, "rb").read()
    encoder = pieces.Encoder(pieces.PieceModel.load(raw), "merges")
    public = sentencepiece.SentencePieceProcessor(model_proto=raw)
    sample = [*texts.values(), "", " ", "  two  blanks ", "日本語 🎉\n\tx", "z" * 400, "Ünïcödé" * 30]
    assert [c.tolist() for c in encoder.encode(sample)] == public.encode(sample)


def test_decoding_frame(spark, docs, texts):
    coded = pieces.encode(docs)
    assert {r.doc_id: r.text for r in pieces.decode(coded).collect()} == texts


def test_language_profiles(spark, docs, texts):
    got = {r.doc_id: r for r in queries.op5_language_profiles(spark, SF).collect()}
    assert all(r.held_out == (zlib.crc32(str(k).encode()) % 3 == 1) for k, r in got.items())
    truth = {r.doc_id: r.lang for r in docs.collect()}
    held = [k for k, r in got.items() if r.held_out]
    assert np.mean([got[k].lang_pred == truth[k] for k in held]) > 0.95

    def profile(strings):
        tally = collections.Counter()
        for t in strings:
            clean = " " + " ".join("".join(c if c.isalpha() else " " for c in t.lower()).split()) + " "
            for n in (1, 2, 3):
                for k in range(len(clean) - n + 1):
                    gram = clean[k : k + n]
                    if gram != " " and " " not in gram[1:-1] and gram.strip():
                        tally[gram] += 1
        key = lambda g: [ord(c) for c in g] + [0] * (3 - len(g))
        return {g: r for r, g in enumerate(sorted(tally, key=lambda g: (-tally[g], key(g)))[:300])}

    own = {name: profile([texts[k] for k in texts if not got[k].held_out and truth[k] == name]) for name in sorted(set(truth.values()))}
    for k in texts:
        mine = profile([texts[k]])
        far = {name: sum(abs(r - p[g]) if g in p else 300 for g, r in mine.items()) / (300 * len(mine)) for name, p in own.items()}
        best = min(far, key=lambda n: (far[n], n))
        assert got[k].lang_pred == best and got[k].score == pytest.approx(1 - far[best])


def test_unknown_letters_are_no_und(spark):
    """Only null and letterless texts are ``und``; letters that no profile knows go to the first language with score 0."""
    learn = spark.createDataFrame([(1, "the town and the hill", "fr"), (2, "la casa del mar", "en")], "doc_id long, text string, lang string")
    asked = [(1, "\u03bb\u03cc\u03b3\u03bf\u03c2"), (2, "\u65e5\u672c"), (3, "q"), (4, None), (5, "12 !"), (6, "")]
    got = {r.doc_id: (r.lang_pred, r.score) for r in langid.predict(spark.createDataFrame(asked, "doc_id long, text string"), langid.fit(learn)).collect()}
    assert got == {1: ("en", 0), 2: ("en", 0), 3: ("en", 0), 4: ("und", 0), 5: ("und", 0), 6: ("und", 0)}


def test_base_quality_counts(spark, texts):
    for r in queries.op6_distribution_divergence(spark, SF).collect():
        text = texts[r.doc_id]
        words = WORD.findall(text)
        grams = list(zip(words, words[1:], words[2:]))
        often = collections.Counter(grams)
        covered = {k + j for k, g in enumerate(grams) if often[g] > 1 for j in range(3)}
        lines = [x for x in text.split("\n") if WORD.search(x)]
        want = (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered))
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (len(words) < 50 or 100 * len(covered) > 50 * len(words)) and not (r.kept and r.base_failed)


def test_divergence_drops_junk_and_keeps_prose(spark, texts):
    got = {r.doc_id: r.kept for r in queries.op6_distribution_divergence(spark, SF).collect()}
    symbols = [k for k, t in texts.items() if len(re.findall(r"[#*$%&|]", t)) > 0.1 * len(t)]
    shouts = [k for k, t in texts.items() if sum(c.isupper() for c in t) > 0.5 * len(t)]
    prose = [k for k, t in texts.items() if len(WORD.findall(t)) >= 60 and not re.search(r"[#*$%&|!@0-9]", t) and len(set(t.split())) > 0.4 * len(t.split())]
    assert prose and np.mean([got[k] for k in prose]) > 0.97
    assert not any(got[k] for k in symbols + shouts)


def test_divergence_is_native(spark, docs):
    plan = divergence.features(docs)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow|Exchange", plan)


def test_rollups_are_idempotent(spark, tmp_path):
    rows = spark.createDataFrame([(1, "a b c", "s", "en", "insert"), (2, "d e", "s", "en", "insert"), (3, "f", None, None, "insert")], "doc_id long, text string, source string, lang string, op string")
    change = spark.createDataFrame([("a b c", "s", "en", "revise_from"), ("a b c d e", "s", "en", "revise_to"), ("f", None, None, "delete")], "text string, source string, lang string, op string")
    store = rollups.RollupStore(spark, f"file://{tmp_path}/r")
    assert store.totals().count() == 0
    words = {"words@1": rollups.word_counter}
    assert [store.commit(b, c, words) for b, c in (("2", change), ("1", rows), ("1", rows), ("2", change))] == [True, True, False, False]
    assert [tuple(r) for r in store.totals().collect()] == [("s", "en", "words@1", 2, 7)]
    with pytest.raises(ValueError):
        store.commit("../x", rows, words)


def test_compaction_keeps_totals_and_ids(spark, tmp_path):
    store = rollups.RollupStore(spark, f"file://{tmp_path}/c")
    names = {"sign": F.lit(9), "tokenizer": F.lit("t"), "tokens": F.lit(3)}
    rows = spark.createDataFrame([(1, "a b", "s", "en"), (2, None, None, None), (3, "c", "s", "en")], "doc_id long, text string, source string, lang string").withColumns(names)
    counters = {"words@1": rollups.word_counter, "byte_bpe_50k@1": rollups.BytePairCounter()}
    for k, (where, op) in enumerate([("true", "insert"), ("doc_id = 3", "delete")]):
        assert store.commit(f"b{k}", rows.where(where).withColumn("op", F.lit(op)), counters)
    before = sorted(map(str, store.totals().collect()))
    assert "words@1" in before[0] + before[-1] and store.compact() == 2 and store.batches() == []
    assert sorted(map(str, store.totals().collect())) == before
    assert not store.commit("b1", rows.withColumn("op", F.lit("insert")), counters)
    assert store.commit("b2", rows.where("doc_id = 1").withColumn("op", F.lit("delete")), counters) and store.compact() == 1 and store.compact() == 0
    assert [(r.source, r.n_docs, r.n_tokens) for r in store.totals().collect()] == [(None, 1, 0)] * 2


def test_rollup_query(spark, texts):
    got = queries.op7_token_rollups(spark, SF).where("tokenizer = 'words@1'").agg(F.sum("n_docs"), F.sum("n_tokens")).first()
    alive = {k: t for k, t in texts.items() if k % 10 != 7}
    assert tuple(got) == (len(alive), sum(len(t.encode().split()) for t in alive.values()))


def _plain_spans(text):
    digits = lambda s: re.sub("[^0-9]", "", s)
    spans = lambda p, ok: [m.span() for m in re.finditer(p, text) if ok(m[0])]
    return {
        "email": spans(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda s: True),
        "ip": spans(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda s: all(int(x) <= 255 for x in s.split("."))),
        "card": spans(r"[0-9]([\x20-]?[0-9])+", lambda s: 13 <= len(digits(s)) <= 19 and sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(digits(s)[::-1])) % 10 == 0),
        "phone": spans(r"\+[0-9][\x20().0-9-]+[0-9]", lambda s: 9 <= len(digits(s)) <= 15),
    }


def test_base_patterns(spark, texts):
    rng = random.Random(8)
    for _ in range(5000):
        text = "".join(rng.choice("ab1290.@+- (_)%") for _ in range(rng.randint(1, 40)))
        assert pii.base_spans(text) == _plain_spans(text)
    for r in queries.op8_skip_chain_field(spark, SF).collect():
        base = pii.spans_text(_plain_spans(texts[r.doc_id]))
        assert r.base_sha256 == hashlib.sha256(base.encode()).hexdigest()
        assert set(base.split(",")) <= set(r.spans.split(","))


def test_field_adds_what_patterns_miss(spark):
    field = pii.fit(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    text = "pay 4465758382889437 4465758382889437 now, in 2024 we had 12 of 30 rooms"
    ((base, every),) = pii.find([text], field)
    assert not base["card"] and [text[a:b] for a, b in every["card"]] == ["4465758382889437"] * 2
    assert pii.mask(text, every) == "pay <CARD> <CARD> now, in 2024 we had 12 of 30 rooms"


def test_field_finds_hidden_mentions(spark):
    """Later mentions that no pattern sees, held out of the fit: most are found with the first, none without it."""
    rng = random.Random(8)
    number = lambda: [f"{rng.randrange(10, 99)}", f"{rng.randrange(100, 999)}", f"{rng.randrange(100, 999)}", f"{rng.randrange(1000, 9999)}"]
    filler = lambda: " ".join(rng.choice(["the", "road", "to", "town", "in", "was", "open"]) for _ in range(12))
    field = pii.fit(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    hits = wrong = 0
    for _ in range(100):
        a, b = number(), number()
        late = f"{filler()} {a[1]} {a[2]} {a[3]} {filler()} {''.join(a[1:])} {filler()}"
        (base, every), (_, other) = pii.find([f"{filler()} +{' '.join(a)} {late}", f"{filler()} +{' '.join(b)} {late}"], field)
        hits += len(every["phone"]) > len(base["phone"])
        wrong += len(other["phone"]) > 1
    assert hits >= 80 and wrong <= 5


def test_messages_are_exact_on_a_tree():
    nodes = pii.Nodes([0] * 3, [0] * 3, [0] * 3, [0, 1, 2], [-1, 3, -1], [[0], [1], [2]], [0] * 3, [""] * 3)
    rng = np.random.default_rng(0)
    field = pii.Field(rng.normal(size=(len(pii._FEATURES), 5)), rng.normal(size=(5, 5)), np.zeros((5, 5)))
    joint = np.exp(field.unary[0][:, None, None] + field.unary[1][None, :, None] + field.unary[2][None, None, :] + field.chain[:, :, None] + field.chain[None, :, :])
    joint[:, [0, 1, 2, 4], :] = 0
    joint /= joint.sum()
    got = pii.marginals(nodes, field, rounds=40)
    assert np.allclose(got[0], joint.sum(axis=(1, 2)), atol=1e-3) and np.allclose(got[2], joint.sum(axis=(0, 1)), atol=1e-3)


def test_pages(spark):
    got = {r.page_id: r for r in queries.op9_site_style_tree(spark, SF).collect()}
    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        inner = re.search("<article>(.*?)</article>", r.html, re.S)[1]
        blocks = (" ".join(html.unescape(re.sub("<[^>]*>", " ", b)).split()) for b in re.split("</?(?:p|h1)>", inner))
        text = "\n".join(b for b in blocks if b)
        assert got[r.page_id].text == text and got[r.page_id].n_chars == len(text)


@pytest.mark.parametrize("limit", [1_000_000, -1])
def test_template_branches_go(spark, limit):
    page = "<html><body><div class='top'>Same words here</div><div class='say'><p>Story {0} &amp; more</p><p>tail {0}</p></div><div>Always this <a href='/x'>link</a></div></body></html>"
    rows = [(k, "http://h.example/x", page.format(k)) for k in range(12)] + [(99, "http://lonely.example/", page.format(99))]
    got = {r.page_id: r.text for r in sitetree.extract(spark.createDataFrame(rows, "page_id long, url string, html string"), broadcast_nodes=limit).collect()}
    assert got[3] == "Story 3 & more\ntail 3"
    assert got[99].startswith("Same words here\nStory 99 & more")


@pytest.mark.parametrize(
    "page,text",
    [
        ("<p>a<br>b<p>c", "a b\nc"), ("<ul><li>x<li>y</ul>z", "x\ny\nz"), ("a < b &lt;c&gt; <!-- no --> d", "a < b <c> d"), ("<script>var x='<p>no</p>'</script>yes", "yes"),
        ("<article><h1>T</h1><p>b</p><div class='comments'><p>c</p></div></article><p>out</p>", "T\nb"), ("<form>f</form><aside>s</aside><p>t<b>u</b>v</p>", "tuv"),
        ("<p title='a>b'>x</p></div></p>y", "x\ny"), ("<table><tr><td>1<td>2<tr><td>3</table>", "1\n2\n3"), ("<p>open <i>never closed", "open never closed"), ("", ""),
    ],
)
def test_walker(page, text):
    assert sitetree.Walker("h").read(page).text() == text


@pytest.mark.parametrize(
    "page,text",
    [
        ("<article class='promo-news'><p>body text</p></article>", "body text"), ("<article><div class='share-price'>12</div><p class='notice'>a</p></article>", "12\na"),
        ("<article><p>a</p><div class='share-buttons'>x</div><div id='comment-list'>y</div></article>", "a"), ("<div hidden>a</div><main class='widget'>b</main>", "b"),
        ("<div>" * 3000 + "<p>deep</p>" + "</div>" * 3000, "deep"),
    ],
)
def test_walker_names(page, text):
    assert sitetree.Walker("h").read(page).text() == text
    assert sitetree.Walker("h", nodes=True).read(page).seen


def _host(pages):
    """Neutral names only: a varying story, a constant box, a box with two states; one near-constant branch in an article."""
    for k in range(pages):
        inner = f"<p>Story {k} of many words {k * 7}</p><section><i>Read all terms before use</i></section><section class='z'><i>Fact {k}</i></section>"
        yield f"<html><body><div class='a'><i>Home</i><i>News</i></div><div class='b'><p>Lead {k}</p></div><div class='c'>{'on' if k % 9 else 'off'}</div><article>{inner}</article></body></html>", f"<html><body><div class='a'><i>Home</i><i>News</i></div><div class='b'><p>Lead {k}</p><p>tail {k * k}</p></div><div class='c'>{'on' if k % 9 else 'off'}</div></body></html>"


def test_importance_decides(spark):
    """The result differs from what names alone give, in articles and outside."""
    rows = [(2 * k + j, "http://h.example/x", page) for k, both in enumerate(_host(20)) for j, page in enumerate(both)]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r.text for r in sitetree.extract(frame).collect()}
    plain = {k: sitetree.Walker("h.example").read(page).text() for k, _, page in rows}
    assert got[6] == "Story 3 of many words 21\nFact 3" and plain[6] == "Story 3 of many words 21\nRead all terms before use\nFact 3"
    assert got[7] == "Lead 3\ntail 9" and plain[7] == "HomeNews\nLead 3\ntail 9\non"
    alone = {r.page_id: r.text for r in sitetree.extract(frame, names=False).collect()}
    assert alone[6] == "Lead 3\n" + got[6] and alone[7] == got[7]


def test_importance_by_hand(spark):
    """Entropies and composites of a small host by plain loops over its trees."""
    import math
    from collections import Counter, defaultdict
    from html.parser import HTMLParser

    pages = [p for both in _host(5) for p in both]

    class Tree(HTMLParser):
        def __init__(self):
            super().__init__()
            self.stack, self.nodes = [], []

        def handle_starttag(self, tag, attrs):
            label = ".".join([tag, *[v for k, v in attrs if k == "class"]])
            if self.stack:
                self.stack[-1]["kids"].append(label)
            path = (*self.stack[-1]["path"], label) if self.stack else (label,)
            self.stack.append({"path": path, "kids": [], "said": ""})

        def handle_data(self, data):
            self.stack[-1]["said"] += data

        def handle_endtag(self, tag):
            self.nodes.append(self.stack.pop())

    looks, texts = defaultdict(Counter), defaultdict(Counter)
    for page in pages:
        tree = Tree()
        tree.feed(page)
        for node in tree.nodes:
            looks[node["path"]][tuple(node["kids"])] += 1
            if node["said"]:
                texts[node["path"]][node["said"]] += 1

    def own(path):
        tally = texts[path] or looks[path]
        n = sum(tally.values())
        return -sum(c / n * math.log(c / n) for c in tally.values()) / math.log(n) if n > 1 else 1.0

    def composite(path):
        below = [(sum(looks[p].values()) * 0.9 ** (len(p) - len(path)), own(p)) for p in looks if p[: len(path)] == path]
        return sum(w * v for w, v in below) / sum(w for w, _ in below)

    want = sorted((sum(looks[p].values()), round(own(p), 9), round(composite(p), 9)) for p in looks)
    frame = spark.createDataFrame([("h", p) for p in pages], "host string, html string")
    got = sorted((r.occurrences, round(abs(r.own), 9), round(r.composite, 9)) for r in sitetree.importance(frame).collect())
    assert got == want


def test_apportionment():
    rng = np.random.default_rng(9)
    for _ in range(60):
        votes, most = rng.integers(0, 60, 6).astype(float), rng.integers(0, 25, 6)
        seats = int(rng.integers(0, 80)) if rng.random() < 0.8 else int(most[votes > 0].sum())
        given = np.zeros(6, int)
        for _ in range(seats):
            q = np.where((given < most) & (votes > 0), votes / (2 * given + 1), -1)
            if q.max() < 0:
                break
            given[q.argmax()] += 1
        assert mixing.sainte_lague(votes, seats, most).tolist() == given.tolist()


def test_small_sources_reach_their_targets(spark):
    rows = [(1, "a b c", "tiny"), (2, "x " * 400, "big"), (None, "y " * 300, "big"), (3, "z " * 90, "big")]
    got = {r.doc_id: r for r in mixing.select_blocks(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert got[1].taken == 3 * round(got[1].target / 3) == 9
    assert abs(sum(r.taken for k, r in got.items() if k != 1) - got[2].target) <= 3


def test_mix_keeps_what_repeated_rows_take(spark):
    """Copies of 40 ids three times each, and names that clash: as many rows as the operator takes, to the row."""
    rows = [(k, f"w{k} " * 5, "s" if k % 2 else "t", r) for k in range(40) for r in (0, 0, 1)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string, _rows int").withColumns({c: F.lit(1) for c in ("_id", "_all", "mix_id", "MIX_TIMES", "n")})
    taken = sum(int(r.taken / r["size"] + 0.5) for r in mixing.select_blocks(frame).collect())
    out = mixing.mix(frame)
    assert out.columns == frame.columns and out.count() == taken


@pytest.mark.parametrize("shard_rows", [4096, 7])
def test_mix(spark, docs, texts, shard_rows):
    got = mixing.select_blocks(docs, shard_rows=shard_rows).collect()
    source = {r.doc_id: r.source for r in docs.collect()}
    size = {k: len(WORD.findall(t)) for k, t in texts.items()}
    assert {r.doc_id: r["size"] for r in got} == size
    total = collections.Counter()
    for k, n in size.items():
        total[source[k]] += n
    names = sorted(total, key=str.encode)
    cap, open_, rest, target = {s: 3 * total[s] for s in names}, set(names), float(sum(size.values())), {}
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    while open_:
        share = {s: rest * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = {s for s in open_ if share[s] > cap[s]}
        target |= {s: cap[s] for s in over} if over else share
        rest -= sum(cap[s] for s in over)
        open_ = open_ - over if over else set()
    taken = collections.Counter()
    for r in got:
        assert r.target == pytest.approx(target[source[r.doc_id]]) and r.source_size == total[source[r.doc_id]] and 0 <= r.taken <= 3 * r["size"]
        taken[source[r.doc_id]] += r.taken
    assert all(abs(taken[s] - target[s]) <= 0.02 * target[s] + 64 for s in names)
    again = {r.doc_id: r.taken for r in mixing.select_blocks(docs.repartition(3), shard_rows=shard_rows).collect()}
    assert again == {r.doc_id: r.taken for r in got}
