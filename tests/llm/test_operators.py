"""Small tables against brute force, and what every operator does with nulls, empties, repeats and clashing names."""

import base64
import hashlib
import math
import os
import random
import tracemalloc
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from quietcount.llm import bpe, jpeg, language, lines, lm, minhash, mixing, quality, search, sharding
from quietcount.llm.components import components

#: After the table's own columns, names that the operators use inside.
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, shard int, node long, row string, key string, own_id long, gone int, new_text string, text_key long, met_id long, met_key long, key_one long, copies int, alike int, `_kept` int, `_text` string"
MORE = (-1, -1, -1, "r", "k", -1, -1, "other", -1, -1, -1, -1, -1, -1, -1, "other")
LONG = " ".join(f"w{i % 977}x{i % 31}" for i in range(30_000))


def _row(doc_id, text, lang="en", source="a"):
    return (doc_id, text, lang, source, len(text or ""), *MORE)


@pytest.fixture(scope="module")
def nasty(spark):
    """Nulls everywhere, empty and very long texts, repeated rows and texts, and columns named like the operators' own."""
    base = "the quick brown fox jumps over the lazy dog and runs away from the other dogs in the yard today"
    near = base.replace("lazy", "lasy")
    rows = [
        _row(1, base), _row(2, base), _row(3, near), _row(4, None), _row(5, ""), _row(6, "   \n\t "), _row(7, "one two"), _row(8, "one two"),
        _row(9, LONG), _row(10, base + "\n" + near + "\n\n" + base), _row(10, base + "\n" + near + "\n\n" + base), _row(None, "a text without an id, which is long enough"),
        _row(12, "1234 5678"), _row(13, base, None, None), _row(14, "über straße größe 日本語 \U0001f600 \x1c\x85 ünïcode", "de", "b"), _row(15, None, None, None), _row(16, "a b c d e f", "en", "z"),
    ]
    return spark.createDataFrame(rows, SCHEMA)


RUNS = {
    "lines": lambda d, s: lines.dedup_lines(d),
    "lines_docs": lambda d, s: lines.deduplicated_documents(d),
    "quality": lambda d, s: quality.grade_documents(d, quality.fit_on(d, s.createDataFrame([(1, 1, 0), (14, 0, 0), (None, 1, 1), (16, None, 0)], "doc_id long, quality int, toxic int"))),
    "bpe": lambda d, s: bpe.encode_documents(d, *bpe.public_vocabulary()),
    "language": lambda d, s: language.identify(d),
    "language_docs": lambda d, s: language.identified_documents(d),
    "sharding": lambda d, s: sharding.shard_by_bytes(d, 4),
    "jpeg": lambda d, s: jpeg.store_documents(d),
    "mixing": lambda d, s: mixing.mix_sources(d),
    "mixing_docs": lambda d, s: mixing.mixed_documents(d),
    "lm": lambda d, s: lm.score_documents(d),
    "minhash": lambda d, s: minhash.near_duplicates(d),
    "minhash_docs": lambda d, s: minhash.one_of_each_group(d),
    "search": lambda d, s: search.top_k(*[d.select(F.col("doc_id").alias("vec_id"), F.when(F.col("text").isNotNull(), F.array(F.length("text").cast("long"), F.lit(2).cast("long"))).alias("v"), "key")] * 2, k=3),
}


@pytest.mark.parametrize("name", RUNS)
def test_nasty_and_empty_tables(spark, nasty, name):
    out = RUNS[name](nasty, spark)
    n = out.count()
    if name in ("quality", "bpe", "language", "sharding", "jpeg", "mixing", "lm", "minhash"):
        assert n == 17
    if name.endswith("_docs"):
        assert out.columns == nasty.columns
        assert out.filter("_text <> 'other' OR new_text <> 'other' OR own_id <> -1 OR _kept <> -1").count() == 0
    assert RUNS[name](nasty.limit(0), spark).count() == 0
    nothing = spark.createDataFrame([(None,) * (5 + len(MORE))] * 3, SCHEMA)
    RUNS[name](nothing, spark).count()


# lines


def _distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_banded_distance():
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("ab") for _ in range(rng.randint(0, 9)))
    for _ in range(5000):
        a, b = word(), word()
        assert lines.within(a, b, 2) == (_distance(a, b) <= 2)


def test_letter_counts_bound_edits():
    rng = random.Random(13)
    texts = ["".join(rng.choice("abcdé日 ") for _ in range(rng.randint(1, 90))) for _ in range(300)]
    packed = [int(x) for x in lines.letter_counts(texts, most_chars=200)]
    assert packed == [int(lines.letter_counts([t])[0]) for t in texts]
    unpack = lambda x: [(x >> (4 * k)) & 15 for k in range(16)]
    assert all(sum(unpack(x)) % 16 == len(t) % 16 for x, t in zip(packed, texts, strict=True))
    for t in texts:
        at = rng.randrange(len(t))
        other = t[:at] + "x" + t[at + 1 :]
        apart = sum(min((a - b) % 16, (b - a) % 16) for a, b in zip(unpack(int(lines.letter_counts([t])[0])), unpack(int(lines.letter_counts([other])[0])), strict=True))
        assert apart <= 2


def test_line_dedup_equals_brute_force(spark):
    rng = random.Random(2)
    stems = ["".join(rng.choice("abcdefg ") for _ in range(rng.randint(1, 40))).strip() + "end" for _ in range(35)]

    def edited(s):
        s = list(s)
        for _ in range(rng.randint(0, 3)):
            at = rng.randrange(len(s))
            rng.choice([lambda: s.__setitem__(at, rng.choice("abcé")), lambda: s.insert(at, "x"), lambda: s.pop(at)])()
        return "".join(s)

    texts = [(i, "\n".join(edited(rng.choice(stems)) for _ in range(rng.randint(1, 5)))) for i in range(60)]
    got = {(r["doc_id"], r["line_no"]): r for r in lines.dedup_lines(spark.createDataFrame(texts, "doc_id long, text string")).collect()}
    occurrences = [(i, k, x.strip()) for i, t in texts for k, x in enumerate(t.split("\n")) if x.strip()]
    first = {}
    for i, k, x in occurrences:
        first.setdefault(x, (i, k))
    links = {x: [y for y in first if y != x and _distance(x, y) <= min(2, min(len(x), len(y)) // 10)] for x in first}
    assert sum(map(len, links.values())) > 50
    assert len(got) == len(occurrences)
    for i, k, x in occurrences:
        r = got[i, k]
        assert (r["class_doc_id"], r["class_line_no"]) == first[x]
        assert r["n_links"] == len(links[x])
        assert r["kept"] == (first[x] == (i, k) and all(first[y] > first[x] for y in links[x]))


def test_a_line_in_every_batch_is_filed_once(spark):
    """Rows that meet grow with the distinct lines, not with the batches that hold them."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 10)
    try:
        docs = spark.createDataFrame([(i, f"a footer that all documents share\n{i:04d} is a line of its own, far from others {i * i:07d}") for i in range(600)], "doc_id long, text string").repartition(8)
        got = lines.dedup_lines(docs)
        footer = got.filter("line_no = 0")
        assert footer.filter("kept").count() == 1 and footer.filter("n_links = 0 AND class_doc_id = 0").count() == 600
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


# quality


def test_likelihood_and_slopes():
    """The loss is minus the log of the grade's probability, and its slopes are those of small steps."""
    rng = np.random.default_rng(4)
    latent, cuts, grades, cost = rng.normal(size=9), np.array([-0.7, 0.1, 1.3]), rng.integers(0, 4, 9), np.array([1.0, 2.0, 0.5, 3.0])
    cdf = lambda z: 1 / (1 + math.exp(-z))

    def loss(latent, cuts):
        edges = [-math.inf, *cuts, math.inf]
        p = [cdf(edges[g + 1] - x) - (cdf(edges[g] - x) if g else 0.0) if g < 3 else 1 - cdf(edges[3] - x) for x, g in zip(latent, grades, strict=True)]
        return -sum(cost[g] * math.log(q) for g, q in zip(grades, p, strict=True)) / len(p)

    value, by_latent, by_cut = quality.loss_and_pull(latent, cuts, grades, cost)
    assert value == pytest.approx(loss(latent, cuts))
    step = lambda n, i: np.eye(n)[i] * 1e-6
    assert by_latent == pytest.approx([(loss(latent + step(9, i), cuts) - loss(latent - step(9, i), cuts)) / 2e-6 for i in range(9)], abs=1e-6)
    assert by_cut == pytest.approx([(loss(latent, cuts + step(3, i)) - loss(latent, cuts - step(3, i))) / 2e-6 for i in range(3)], abs=1e-6)


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.1"), reason="needs the larger tables")
def test_quality_on_held_out_labels(spark):
    """Fitted without the labels of every fifth id: clean documents stay, poor and toxic ones go."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    out = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    model = quality.fit_on(docs, labels.filter(~out))
    kept = quality.grade_documents(docs, model).join(quality.graded(labels.filter(out)), "doc_id").groupBy("grade").agg(F.avg(F.col("kept").cast("double")).alias("kept"))
    share = {r["grade"]: r["kept"] for r in kept.collect()}
    print(share)
    assert share[2] >= 0.95 and share[0] <= 0.05 and share[1] <= 0.15


def test_quality_separates_grades(spark, sf_dir):
    rng = random.Random(3)
    neutral = [f"word{i}" for i in range(300)]

    def text(grade):
        words = [rng.choice(neutral) for _ in range(80)]
        if grade == 0:
            words = [w.upper() + "!!" for w in words]
        elif grade == 1:
            words[rng.randrange(80)] = "awfulword" + rng.choice(["", "s"])
        return " ".join(words)

    grades = [i % 3 for i in range(900)]
    docs = spark.createDataFrame([(i, text(g)) for i, g in enumerate(grades)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(g > 0), int(g == 1)) for i, g in enumerate(grades) if i < 600], "doc_id long, quality int, toxic int")
    model = quality.fit_on(docs, labels)
    assert model.thresholds[0] < model.thresholds[1]
    held = [r for r in quality.grade_documents(docs, model).collect() if r["doc_id"] >= 600]
    assert sum(r["kept"] == (grades[r["doc_id"]] == 2) for r in held) / len(held) > 0.95
    assert all(0 <= r["expected_grade"] <= 2 and 0 <= r["tail_probability"] <= 1 for r in held)


# byte-level BPE


def test_bpe_equals_tiktoken_and_round_trips(spark, nasty):
    from quietcount import _tokenizer_assets
    import tiktoken

    tokens, pattern = bpe.public_vocabulary()
    with open(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    other = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    rng = random.Random(4)
    alphabet = "aaab  \n\t\x1c\x85　é日本語1२'sS .,!?ßÖ😀‍\r\x0bZz thehe"
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 60))) for _ in range(3000)] + ["a" * 80, "", "   ", "it's  we'll"]
    codec = bpe.BlockCodec(tokens, pattern)
    assert [r.tolist() for r in codec.encode(texts)] == [other.encode_ordinary(t) for t in texts]
    for r in bpe.encode_documents(nasty, tokens, pattern, block_chars=500).join(nasty.select("doc_id", "text").distinct(), "doc_id").collect():
        text = (r["text"] or "").encode()
        ids = np.frombuffer(r["ids"], dtype="<u4")
        assert ids.tolist() == other.encode_ordinary(text.decode()) and r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(r["ids"]).hexdigest() and r["decoded_sha256"] == hashlib.sha256(text).hexdigest()


# language


def test_language_accuracy_and_rules(spark, sf_dir, nasty):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = language.identify(docs).join(docs.select("doc_id", "lang"), "doc_id")
    held = found.filter((F.crc32(F.col("doc_id").cast("string")) % 4) == 2)
    assert held.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double"))).first()[0] >= 0.97
    rules = {r["doc_id"]: r for r in language.identify(nasty).collect()}
    assert all(rules[i]["lang_pred"] == "und" and rules[i]["score"] == 0 for i in (4, 5, 6, 12, 15))
    assert {r["doc_id"] for r in language.identified_documents(nasty).collect()}.isdisjoint({4, 5, 6, 12, 15})


def test_kernel_is_the_presence_kernel():
    texts = ["abcab", "bcd xyz"]
    model = language.fit(texts, ["a", "b"], landmarks_per_language=1)
    grams = lambda t: {t[i : i + n] for n in (1, 2, 3) for i in range(len(t) - n + 1)}
    padded = [t + " " for t in texts]  # a text ends like a word
    kernel = lambda x, y: len(grams(x) & grams(y)) / math.sqrt(len(grams(x)) * len(grams(y)))
    assert np.allclose(model._kernel(model.presence(texts)), [[kernel(x, y) for y in padded] for x in padded], atol=1e-5)


def test_large_alphabets_keep_their_letters(monkeypatch):
    """Letters past any table's size still tell languages apart, by search as by table."""
    rng = random.Random(1)
    draw = lambda low: "".join(chr(low + rng.randrange(900)) for _ in range(300))
    texts, labels = [draw(0x4E00) for _ in range(30)] + [draw(0x5600) for _ in range(30)], ["a"] * 30 + ["b"] * 30
    model = language.fit(texts, labels, landmarks_per_language=20)
    assert model.base > 1000
    fresh = [draw(0x4E00), draw(0x5600)]
    assert [model.languages[k] for k in model.scores(fresh).argmax(axis=1)] == ["a", "b"]
    small = language.fit(["abcab", "bcd xyz"], ["a", "b"])
    dense = small.presence(["abc xbcd", "zzz"])
    monkeypatch.setattr(language, "DENSE", 1)
    assert (dense == small.presence(["abc xbcd", "zzz"])).all()


def test_language_learns_from_every_labelled_row(spark):
    """Weights are those of all labelled texts and floors those of all held-out ones, not of the first few hundred."""
    rng = random.Random(3)
    words = {"a": [f"{x}{y}" for x in "abcde" for y in "mnop"], "b": [f"{x}{y}" for x in "vwxyz" for y in "cdem"]}
    rows = [(i, " ".join(rng.choices(words["ab"[i % 2]] + words["ba"[i % 2]][: rng.randrange(12)], k=rng.randint(9, 40))), "ab"[i % 2]) for i in range(1600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(5)
    held = lambda r: zlib.crc32(str(r[0]).encode()) % 4 == 2
    known = [r for r in rows if not held(r)]
    assert min(sum(r[2] == v for r in known) for v in "ab") > 500
    model = language.learn(docs, per_language=10)
    marks, root = language.based(*language.landmark_texts(docs, per_language=10), 10)
    texts, labels = [r[1] for r in known], [r[2] for r in known]
    whole = language.solve(marks, root, language.moments(marks, root, texts, labels, {v: labels.count(v) for v in "ab"}))
    fresh = [r[1] for r in rows if held(r)]
    assert np.allclose(model.scores(fresh), whole.scores(fresh), atol=1e-4)
    assert (model.weights == language.learn(docs, per_language=10).weights).all()
    seen = np.concatenate([model.evidence([t])[1] for t in fresh if len(t) >= language.LEAST_CHARS])
    assert np.allclose(language.floors(docs, model), np.quantile(seen, language.LOW, axis=0, method="lower") * language.SLACK, atol=1e-5)


# sharding


def test_sharding_law(spark):
    rng = random.Random(5)
    rows = [(i, "x" * rng.randint(0, 3000)) for i in range(600)] + [(1000 + i, "copy" * 30) for i in range(40)] + [(2000, None), (2001, None)]
    got = sharding.shard_by_bytes(spark.createDataFrame(rows, "doc_id long, text string"), 8, block_groups=64, fan_in=3, slot_rows=10).collect()
    texts = dict(rows)
    assert len(got) == len(rows)
    by_text = {}
    for r in got:
        t = texts[r["doc_id"]]
        assert r["size"] == len(t or "") + 16 and r["text_crc32"] == zlib.crc32((t or "").encode()) and r["grown_shard"] is None
        by_text.setdefault(t, set()).add(r["shard"])
    assert all(len(s) == 1 for s in by_text.values())
    for s in range(8):
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(sum(r["shard"] == s for r in got)))
    sums = [sum(r["size"] for r in got if r["shard"] == s) for s in range(8)]
    assert max(sums) - min(sums) <= sum(sums) / 8 / 1000  # a thousandth of a shard


def test_differencing_beats_greedy():
    rng = np.random.default_rng(6)
    sizes = rng.integers(1, 10_000, 200)
    table = np.zeros((200, 5), dtype=np.int64)
    table[:, -1] = sizes
    kk = np.bincount(sharding.difference(table)[:, -1], weights=sizes, minlength=5)
    greedy = np.zeros(5)
    for s in sorted(sizes, reverse=True):
        greedy[greedy.argmin()] += s
    assert kk.sum() == sizes.sum() and np.ptp(kk) <= np.ptp(greedy)


# JPEG


def test_payloads_round_trip():
    rng = random.Random(7)
    payloads = [bytes(rng.choice([0, 128, 128, 128, 255, rng.randint(0, 255)]) for _ in range(64 * rng.randint(1, 40))) for _ in range(60)]
    payloads += [b"\x80" * 64, b"\x80" * 640, b"\0" * 64, b"\xff" * 6400]
    media = jpeg.write_payloads(payloads)
    pictures = [jpeg.parse(m) for m in media]
    for p, pic, (blocks, owner) in zip(payloads, pictures, jpeg.decode_scans(media, pictures), strict=True):
        assert jpeg.payload_of(pic, blocks) == p
        thumb = jpeg.luminance_thumbnail(pic, blocks, owner)
        assert thumb.shape == (pic.height // 8, pic.width // 8) and len(jpeg.average_hash(thumb)) == 16


def test_interleaved_components_decode():
    """A 32 x 16 picture, luminance 2 x 1 against two colours, without restart markers, written bit by bit."""
    dc, ac = jpeg.code_table(jpeg.DC_COUNTS, jpeg.DC_SYMBOLS), jpeg.code_table(jpeg.AC_COUNTS, jpeg.AC_SYMBOLS)
    rng = random.Random(8)
    bits, last, true = "", {1: 0, 2: 0, 3: 0}, []

    def put(value, size):
        return format(value if value >= 0 else value + (1 << size) - 1, f"0{size}b") if size else ""

    for _ in range(4):
        for c in (1, 1, 2, 3):
            block = np.zeros(64, dtype=np.int64)
            block[0] = rng.randint(-200, 200)
            for k in rng.sample(range(1, 64), rng.randint(0, 5)):
                block[k] = rng.choice([-300, -1, 1, 7, 90])
            true.append((c, block))
            size = int(abs(block[0] - last[c])).bit_length()
            bits += format(dc[0][size], f"0{dc[1][size]}b") + put(int(block[0] - last[c]), size)
            last[c] = block[0]
            run = 0
            for v in block[1:]:
                if v == 0:
                    run += 1
                    continue
                while run > 15:
                    bits += format(ac[0][0xF0], f"0{ac[1][0xF0]}b")
                    run -= 16
                size = int(abs(v)).bit_length()
                bits += format(ac[0][run << 4 | size], f"0{ac[1][run << 4 | size]}b") + put(int(v), size)
                run = 0
            if run:
                bits += format(ac[0][0], f"0{ac[1][0]}b")
    bits += "1" * (-len(bits) % 8)
    scan = bytes(int(bits[i : i + 8], 2) for i in range(0, len(bits), 8)).replace(b"\xff", b"\xff\0")
    seg = jpeg._segment
    data = b"\xff\xd8" + seg(0xFFDB, b"\0" + b"\x02" * 64) + seg(0xFFC0, bytes([8, 0, 16, 0, 32, 3, 1, 0x21, 0, 2, 0x11, 0, 3, 0x11, 0]))
    data += seg(0xFFC4, b"\0" + bytes(jpeg.DC_COUNTS) + bytes(jpeg.DC_SYMBOLS) + b"\x10" + bytes(jpeg.AC_COUNTS) + bytes(jpeg.AC_SYMBOLS))
    data += seg(0xFFDA, bytes([3, 1, 0, 2, 0, 3, 0, 0, 63, 0])) + scan + b"\xff\xd9"
    pic = jpeg.parse(data)
    blocks, owner = jpeg.decode_scans([data], [pic])[0]
    assert owner.tolist() == [c for c, _ in true] and (blocks == np.stack([b for _, b in true])).all()
    assert jpeg.luminance_thumbnail(pic, blocks, owner).shape == (2, 4)
    with pytest.raises(ValueError):
        jpeg.parse(b"not a picture")


def test_media_of_documents(spark, nasty):
    rows = {(r["doc_id"], r["payload_sha256"]): r for r in jpeg.store_documents(nasty, batch_bytes=2000).collect()}
    for r in nasty.collect():
        n, payload = jpeg.padded(r["text"])
        got = rows[r["doc_id"], hashlib.sha256(payload).hexdigest()]
        assert (got["n_bytes"], got["payload_bytes"], got["tail_crc32"]) == (n, len(payload), zlib.crc32(payload[-64:]))
        assert len(payload) % 64 == 0 and got["media_bytes"] == len(got["media"]) and got["media_sha256"] == hashlib.sha256(got["media"]).hexdigest()


# mixing


def test_mix_meets_targets(spark):
    rng = random.Random(9)
    rows = [(i, " ".join("w" for _ in range(rng.randint(0, 60))), rng.choice(["a", "b", "b", "b", "c", None, "é", "z"])) for i in range(800)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix_sources(docs, bucket_rows=50).collect()
    size = {i: len(t.split()) for i, t, _ in rows}
    total = {}
    for i, t, s in rows:
        total[s] = total.get(s, 0) + len(t.split())
    order = sorted((s for s in total if s is not None)) + [None]
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(order)}
    target, left = {}, set(order)
    while True:  # share, cap, and share the excess again
        level = (sum(total.values()) - sum(target.values())) / sum(weight[s] for s in left)
        over = [s for s in left if weight[s] * level > 3 * total[s]]
        if not over:
            break
        for s in over:
            target[s] = 3 * total[s]
            left.discard(s)
    target |= {s: weight[s] * level for s in left}
    source = {i: s for i, _, s in rows}
    taken = Counter()
    for r in got:
        s = source[r["doc_id"]]
        taken[s] += r["taken"]
        assert r["size"] == size[r["doc_id"]] and r["source_size"] == total[s] and r["taken"] <= 3 * r["size"]
        assert r["target"] == pytest.approx(target[s])
    assert all(abs(taken[s] - target[s]) <= 0.5 for s in order)
    assert sorted(map(tuple, got)) == sorted(map(tuple, mixing.mix_sources(docs.repartition(7), bucket_rows=50).collect()))
    mixed = mixing.mixed_documents(docs)
    assert mixed.columns == docs.columns and abs(sum(size[r["doc_id"]] for r in mixed.collect()) - sum(size.values())) < 60 * len(order)


# language model


def _split(rows):
    return [r for r in rows if zlib.crc32(str(r[0]).encode()) % 5 != 1], [r for r in rows if zlib.crc32(str(r[0]).encode()) % 5 == 1]


def test_base_score(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    got = {r["doc_id"]: r for r in lm.score_documents(docs, block_chars=40_000, part_tokens=9_000).collect()}
    rows = docs.select("doc_id", "text").collect()
    count = Counter()
    for _, text in _split(rows)[0]:
        count.update(lm.tokens(text))
    n, v = sum(count.values()), len(count)
    for r in rows:
        own = lm.tokens(r["text"])
        g = got[r["doc_id"]]
        assert (g["n_tokens"], g["n_known"], g["train_tokens"]) == (len(own), sum(count[w] > 0 for w in own), n)
        assert g["base_score"] == pytest.approx(sum(math.log10((count[w] + 0.5) / (n + 0.5 * (v + 1))) for w in own))


def test_score_follows_the_seating(spark):
    """Scores are those that plain counting and the kept seating give, whatever the blocks and partitions."""
    rng = random.Random(10)
    word = lambda: rng.choice("abcdefgh") * rng.choice([1, 1, 1, 2, 3])
    rows = [(i, " ".join(word() for _ in range(rng.randint(0, 30)))) for i in range(300)] + [(301, None), (302, "never zzz seen")]
    train, _ = _split(rows)
    pairs, words = Counter(), Counter()
    for _, text in train:
        own = lm.tokens(text)
        words.update(own)
        pairs.update(zip([lm.END, *own[:-1]], own, strict=True))
    letters = np.zeros(65_536)
    for w in words:
        for x, y in zip(b"\n" + w, w + b"\n", strict=True):
            letters[x * 256 + y] += 1
    # the operator counts spellings once a block, so one block here
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    table = lm.spelling_table(letters)
    hashes = {w: lm.word_hash(w) for w in words}
    again = spark.createDataFrame([(0, k, 0, hashes[a], hashes[b], c) for k, ((a, b), c) in enumerate(pairs.items()) if c > 1], "p int, k int, u int, before long, after long, c long").coalesce(2)
    singles = Counter(a for (a, _), c in pairs.items() if c == 1)
    contexts = spark.createDataFrame([(hashes[w], singles[w]) for w in words], "before long, singles long")
    known = spark.createDataFrame([(hashes[w], c, float(lm.spell([w], table)[0])) for w, c in words.items()], "after long, c long, g double")
    state, facts, rates = lm.seatings(again, contexts, known, 4, 2)
    seated = {(r["before"], r["after"]): r["total"] / 2 for r in state.collect()}
    parent = {r["after"]: r["parent"] for r in facts.collect()}
    assert len(seated) == sum(c > 1 for c in pairs.values()) > 20
    # over all words, seen or not, the parent and every context sum to one
    g = sum(float(lm.spell([w], table)[0]) for w in words)
    assert sum(parent.values()) + rates.parent_new() * (1 - g) == pytest.approx(1)
    tables = lambda a: sum(seated.get((hashes[x], hashes[y]), 1) for x, y in pairs if x == a)
    customers = lambda a: sum(c for (x, _), c in pairs.items() if x == a)
    p = lambda w: parent.get(lm.word_hash(w), rates.parent_new() * float(lm.spell([w], table)[0]))

    def chance(a, b):
        own = pairs[a, b] - rates.d1 * (seated.get((hashes[a], hashes[b]), 1)) if pairs[a, b] else 0.0
        return (own + (rates.s1 + rates.d1 * tables(a)) * p(b)) / (rates.s1 + customers(a))

    for a in list(words)[:5]:
        unseen = rates.s1 + rates.d1 * tables(a)
        assert sum(chance(a, b) for b in words) + unseen * rates.parent_new() * (1 - g) / (rates.s1 + customers(a)) == pytest.approx(1)
    for options in ({}, {"part_tokens": 700}):
        got = {r["doc_id"]: r["score"] for r in lm.score_documents(docs, **options).collect()}
        for i, text in rows:
            own = lm.tokens(text)
            assert got[i] == pytest.approx(sum(math.log10(chance(a, b)) for a, b in zip([lm.END, *own[:-1]], own, strict=True)), rel=1e-9), (i, options)


def test_held_out_perplexity(spark):
    """The model beats single words and a plain interpolated bigram, which spell unseen words alike; nonsense scores lowest."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rng = random.Random(1)
    held = [i for i in range(900_000, 900_100) if zlib.crc32(str(i).encode()) % 5 == 1][:2]
    train, out = _split([tuple(r) for r in docs.collect()])
    words, pairs, heads = Counter(), Counter(), Counter()
    for _, text in train:
        own = lm.tokens(text)
        words.update(own)
        pairs.update(zip([lm.END, *own[:-1]], own, strict=True))
        heads.update([lm.END, *own[:-1]])
    middle = sorted(w for w, c in words.items() if 5 <= c <= 20)
    odd = [" ".join("".join(rng.choice("qxzwkvj") for _ in range(7)) for _ in range(200)), b" ".join(rng.choices(middle, k=200)).decode()]
    got = {r["doc_id"]: r["score"] for r in lm.score_documents(docs.unionByName(spark.createDataFrame(list(zip(held, odd, strict=True)), "doc_id long, text string"))).collect()}
    assert got[held[0]] < got[held[1]]
    letters = np.zeros(65_536)
    for w in words:
        for x, y in zip(b"\n" + w, w + b"\n", strict=True):
            letters[x * 256 + y] += 1
    table, n = lm.spelling_table(letters), sum(words.values())
    unseen = sum(c == 1 for c in words.values()) / n  # as often as a training token was a new word
    single = lambda b: (1 - unseen) * words[b] / n + unseen * float(lm.spell([b], table)[0])
    tokens, mine, base, bigram = 0, 0.0, 0.0, 0.0
    for i, text in out:
        own = lm.tokens(text)
        tokens += len(own)
        mine += got[i]
        base += sum(math.log10(single(b)) for b in own)
        bigram += sum(math.log10(0.5 * pairs[a, b] / max(1, heads[a]) + 0.5 * single(b)) for a, b in zip([lm.END, *own[:-1]], own, strict=True))
    print(tokens, [10 ** (-x / tokens) for x in (mine, bigram, base)])
    assert mine > bigram and mine > base


def test_every_word_before_has_its_own_restaurant(spark):
    """Words before that end alike, which classes by their last bytes would merge, are told apart."""
    follows = {"aaxx": "one", "bbxx": "two", "ccxx": "three"}
    rows = [(i, f"{k} {follows[k]}") for i, k in enumerate(list(follows) * 100)]
    held = [i for i in range(1000, 1100) if zlib.crc32(str(i).encode()) % 5 == 1]
    probes = {(k, w): held[i] for i, (k, w) in enumerate((k, w) for k in follows for w in follows.values())}
    docs = spark.createDataFrame(rows + [(i, f"{k} {w}") for (k, w), i in probes.items()], "doc_id long, text string")
    got = {r["doc_id"]: r["score"] for r in lm.score_documents(docs, block_chars=300).collect()}
    for k in follows:
        assert all(got[probes[k, follows[k]]] > got[probes[k, w]] + 1 for w in follows.values() if w != follows[k])


def test_tables_are_drawn_in_little_memory(monkeypatch):
    """However many dishes have many customers; the draws don't hang on how many are drawn at once."""
    count = np.full(9000, 900)
    draw = lambda: lm.draw_tables(count, np.full(9000, 50.0), 1.0, 0.7, np.full(9000, 1e-4), np.arange(9000, dtype=np.uint64))
    lm.stirling(0.7, lm.EXACT)
    tracemalloc.start()
    first = draw()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    monkeypatch.setattr(lm, "AT_ONCE", 4_000_000)
    assert peak < 40e6 and (draw() == first).all()


def test_tables_follow_their_law():
    """Draws have the frequencies that listing every seating of a dish's customers gives."""
    strength, discount, others, chance = 0.7, 0.4, 5.0, 0.05

    def weights(sizes, left, weight, out):
        if not left:
            out[len(sizes)] += weight
            return
        for i, n in enumerate(sizes):
            weights([*sizes[:i], n + 1, *sizes[i + 1 :]], left - 1, weight * (n - discount), out)
        weights([*sizes, 1], left - 1, weight * (strength + discount * (others + len(sizes))) * chance, out)

    for c in (2, 3, 5):
        law = Counter()
        weights([], c, 1.0, law)
        n = 40_000
        got = Counter(lm.draw_tables(np.full(n, c), np.full(n, others), strength, discount, np.full(n, chance), np.arange(n, dtype=np.uint64)))
        for t in range(1, c + 1):
            p = law[t] / sum(law.values())
            assert abs(got[t] / n - p) < 4 * math.sqrt(p * (1 - p) / n) + 1e-9


@pytest.mark.parametrize("discount,chance,others", [(0.6, 0.02, 40.0), (0.9, 0.05, 3000.0), (0.5, 0.3, 400.0), (0.95, 1e-4, 5000.0)])
def test_approximate_tables_are_near(monkeypatch, discount, chance, others):
    """What is used past EXACT customers, against the exact law where both can be had."""
    n, c = 2000, 1000
    args = (np.full(n, c), np.full(n, others), 1.0, discount, np.full(n, chance), np.arange(n, dtype=np.uint64))
    exact = lm.draw_tables(*args)
    monkeypatch.setattr(lm, "EXACT", 400)
    near = lm.draw_tables(*args)
    print(exact.mean(), near.mean(), exact.std(), near.std())
    assert abs(near.mean() / exact.mean() - 1) < 0.03 and abs(near.std() - exact.std()) < 0.1 * exact.std() + 0.1


# search


def test_top_k_equals_brute_force(spark):
    rng = np.random.default_rng(11)
    rows = [(i, [float(x) for x in rng.normal(0, 0.2, 12)]) for i in range(400)]
    rows += [(1000 + i, rows[7][1]) for i in range(30)] + [(2000, None), (2001, [1.0, None]), (2002, [float("nan")] * 12), (2003, [float("inf")] * 12), (2050, []), (None, [0.1] * 12)]
    vectors = search.integer_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>"))
    got = {}
    for r in search.top_k(vectors, vectors.filter("vec_id % 50 = 0"), block_rows=100, query_rows=3).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    whole = {r["vec_id"]: np.array(list(r["v"]) + [0] * (12 - len(r["v"]))) for r in vectors.collect()}
    assert len(whole) == 431
    for q in (i for i in whole if i % 50 == 0):
        best = sorted(((-int(whole[q] @ v), i) for i, v in whole.items() if i != q))[:5]
        assert sorted(got[q]) == [(k + 1, i, -s) for k, (s, i) in enumerate(best)]


def test_postings_are_left_unread():
    """On skewed components the proof comes before the last levels; the answers are those of brute force."""
    rng = np.random.default_rng(5)
    vectors = np.rint(rng.standard_t(2, size=(3000, 24)) * 100)
    ids = np.arange(3000)
    found, read = search.ImpactIndex(ids, vectors).search(ids[:40], vectors[:40], 5)
    assert read.max() < len(search.ImpactIndex(ids, vectors).segments)
    for q, (scores, at) in enumerate(found):
        whole = vectors @ vectors[q]
        whole[q] = -np.inf
        assert at.tolist() == np.lexsort((ids, -whole))[:5].tolist() and (scores == whole[at]).all()


def test_repeated_queries_and_large_components(spark):
    rows = [(0, [1, 0]), (0, [0, 1]), (1, [5, 1]), (2, [1, 5]), (2, [1, 5])]
    vectors = spark.createDataFrame(rows, "vec_id long, v array<long>")
    got = sorted(map(tuple, search.top_k(vectors, vectors.filter("vec_id = 0"), k=2).collect()))
    assert got == sorted([(0, 1, 1, 5), (0, 2, 2, 1), (0, 1, 2, 5), (0, 2, 2, 5)])
    with pytest.raises(Exception, match="too large"):
        big = spark.createDataFrame([(0, [1 << 40]), (1, [1 << 40])], "vec_id long, v array<long>")
        search.top_k(big, big).collect()


# near-duplicates


def test_components(spark):
    edges = [(1, 2), (2, 3), (3, 4), (10, 11), (5, 5), (11, 12), (12, 10), (-4, 20)] + [(100 + i, 101 + i) for i in range(40)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 1, 10: 10, 11: 10, 12: 10, -4: -4, 20: -4} | {100 + i: 100 for i in range(41)}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_hubs_meet_their_least_by_broadcast(spark, monkeypatch):
    from quietcount.llm import components as module

    monkeypatch.setattr(module, "HUBS", 4)
    edges = [(0, i) for i in range(1, 300)] + [(400 + i, 300) for i in range(90)] + [(299, 489)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert set(got.values()) == {0} and len(got) == 391


def test_components_keep_plans_small(spark, monkeypatch):
    """Chains that no task sees whole take steps, whose plans hold one half of a step each; stars take none."""
    from quietcount.llm import components as module

    sizes, pin = [], module.pinned
    plan = lambda df: df._jdf.queryExecution().optimizedPlan().toString().count("\n")
    monkeypatch.setattr(module, "pinned", lambda df: (sizes.append(plan(df)), pin(df))[1])
    monkeypatch.setattr(module, "THINNED", 16)
    chain = spark.range(0, 2000, 1, 8).selectExpr("(id * 7919) % 2001 AS u", "((id + 1) * 7919) % 2001 AS v").repartition(8, "v")
    got = {r["node"]: r["component"] for r in components(chain).collect()}
    assert set(got.values()) == {0} and len(got) == 2001
    assert len(sizes) > 1 and max(sizes) < 60
    sizes.clear()
    stars = spark.createDataFrame([(7 * (i // 9), 7 * (i // 9) + 1 + i % 6) for i in range(90)], "u long, v long").repartition(4, "u")
    got = {r["node"]: r["component"] for r in components(stars).collect()}
    assert all(n // 7 * 7 == c for n, c in got.items()) and len(got) == 70 and len(sizes) == 1


def test_one_row_of_each_group_stays(spark):
    base = " ".join(f"w{i}" for i in range(40))
    rows = [(5, base), (5, base), (5, "another text under the same id of its own"), (7, base + " more"), (None, base), (None, "a text without any id at all but with words"), (None, "a text without any id at all but with words"), (9, None), (10, "  ")]
    kept = sorted((r["doc_id"] or 0, r["text"] or "") for r in minhash.one_of_each_group(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert kept == sorted([(5, base), (5, rows[2][1]), (0, rows[5][1]), (9, ""), (10, "  ")])
    found = minhash.near_duplicates(spark.createDataFrame(rows[:5], "doc_id long, text string"), least_agree=0).collect()
    assert [r["component_id"] for r in found if r["n_shingles"] > 30] == [5] * 4


def test_near_duplicates_equal_brute_force(spark):
    rng = random.Random(12)
    word = lambda: rng.choice(["alpha", "beta", "gamma", "delta", "eps", "zeta"]) + str(rng.randint(0, 40))
    stems = [[word() for _ in range(rng.randint(3, 120))] for _ in range(12)]
    rows = []
    for i in range(160):
        words = list(rng.choice(stems))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 4])):
            words[rng.randrange(len(words))] = word()
        rows.append((i, " ".join(words).title() if i % 3 else "\t".join(words)))
    got = {r["doc_id"]: r for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    sets = {i: (lambda w: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)})(t.lower().split()) for i, t in rows}
    name = {i: i for i in sets}
    for _ in range(200):
        for i in sets:
            for j in sets:
                if i < j and name[i] != name[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                    low, high = sorted((name[i], name[j]))
                    name = {k: low if v == high else v for k, v in name.items()}
        break
    assert len(set(name.values())) < 150
    for i in sets:
        assert (got[i]["n_shingles"], got[i]["component_id"], got[i]["kept"]) == (len(sets[i]), name[i], name[i] == i)


def test_large_clusters_are_dealt_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(minhash, "NODES", 8)
    base = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(base[:k] + [f"x{i}"] + base[k + 1 :])) for i, k in enumerate([59] * 40)]
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["component_id"] for r in got} == {0} and sum(r["kept"] for r in got) == 1
