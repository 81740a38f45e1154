"""The pipeline operators against plain versions, on hostile small fixtures."""

import base64
import collections
import hashlib
import random
import re
import zipfile
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from neighborank.llm import gif, languages, mixing, near_dedup, packing, quality, repeats, secrets, toxicity, warc_zip
from neighborank.llm.common import scratch

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def hostile(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, hot copies, near copies, periods."""
    rng = random.Random(5)
    words = ["alpha", "beta", "gamma", "délta", "Épsilon", "zeta.", "eta,", "theta", "iota", "kappa"]

    def prose(n):
        return " ".join(rng.choice(words) + str(rng.randrange(40)) for _ in range(n))

    base, passage = prose(120), prose(45)
    texts = [None, "", " \n\t", "one", "two words", base, base, base, base + " tail", "head " + base, "x" * 700, "ab" * 500, passage + prose(10), prose(5) + passage, prose(3000), "\U0001f600 émoji " * 30]
    texts += [base.replace("alpha1 ", f"q{i} ", 1) for i in range(6)] + [prose(60) for _ in range(6)]
    rows = [(i, t, "en" if i % 2 else None, ["a", "b", None][i % 3], 0) for i, t in enumerate(texts)]
    rows += [rows[5], (None, base, None, None, None), (None, None, None, None, None)]
    return rows, spark.createDataFrame(rows, DOCS).cache()


def test_mixing(spark, hostile):
    rows, docs = hostile
    sized = mixing.with_sizes(docs)
    got = mixing.mixture(sized, sized).collect()
    assert len(got) == len(rows)
    words = collections.Counter()
    for _, t, _, s, _ in rows:
        words[s] += len(WORD.findall(t or ""))
    assert {r["source"]: r["source_size"] for r in got} == dict(words)
    targets = {r["source"]: r["target"] for r in got}
    assert sum(targets.values()) == pytest.approx(sum(words.values()))
    for s in words:
        assert targets[s] <= 3 * words[s]
        taken, largest = sum(r["taken"] for r in got if r["source"] == s), max(r["size"] for r in got if r["source"] == s)
        assert abs(taken - targets[s]) <= largest
    order = mixing.training_order(docs)
    assert order.columns == [*docs.columns, "position"] and order.count() == sum(r["copies"] for r in got)
    assert mixing.training_order(docs.limit(0)).count() == 0


def linked_plain(texts, n, percent):
    sets = []
    for t in texts:
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + n]) for i in range(len(w) - n + 1)} or ({tuple(w)} if w else set()))
    up = list(range(len(texts)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            k = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * k >= percent * (len(sets[i]) + len(sets[j]) - k):
                up[max(root(i), root(j))] = min(root(i), root(j))
    return sets, [root(i) for i in range(len(texts))]


@pytest.mark.parametrize("rounds,block", [(3, 400), (0, 2)])
def test_near_duplicates(spark, hostile, monkeypatch, rounds, block):
    monkeypatch.setattr(near_dedup, "ROUNDS", rounds)
    monkeypatch.setattr(near_dedup, "BLOCK", block)
    rows = [r for r in hostile[0] if r[0] is not None]
    rows = rows[:-1]  # ids are unique here
    sets, roots = linked_plain([r[1] for r in rows], 3, 85)
    got = {r["doc_id"]: r for r in near_dedup.near_duplicates(spark.createDataFrame(rows, DOCS), 3, 85).collect()}
    for i, r in enumerate(rows):
        assert (got[r[0]]["n_shingles"], got[r[0]]["component_id"]) == (len(sets[i]), rows[roots[i]][0])
    if rounds:
        assert near_dedup.near_duplicates(hostile[1]).count() == len(hostile[0])
        assert near_dedup.near_duplicates(hostile[1].limit(0)).count() == 0


def test_languages_on_held_out_rows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = languages.op3_language(spark, "/root/testdata/sf0.01").join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang_pred"] == r["lang"] for r in got) / len(got) > 0.95
    model = languages.fit(docs)
    assert model.predict("123 456")[0] == model.predict("")[0] == languages.UNKNOWN


def test_language_cases(spark, hostile):
    rows, docs = hostile
    got = languages.predict(docs, languages.fit(docs), ["doc_id"]).collect()
    assert len(got) == len(rows) and {r["lang_pred"] for r in got} == {"en", "und"}
    clash = docs.selectExpr("*", "1 AS score", "'x' AS lang_pred")
    assert languages.accepted(clash, languages.fit(docs)).columns == clash.columns


def test_copies_do_not_crowd_out_texts(spark):
    """A language whose rows are nearly all copies of one text is learned from its other texts."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("lang is not null")
    one = docs.where("lang = 'de'").orderBy("doc_id").limit(1)
    copies = one.crossJoin(spark.range(100_000)).select(*docs.columns)
    model = languages.fit(docs.unionByName(copies))
    rows = docs.where("lang = 'de'").select("text").collect()
    assert sum(model.predict(r["text"])[0] == "de" for r in rows) / len(rows) > 0.95


def test_fuzzy_lexicon_matches_edit_distance():
    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row, last = [i], row
            for j, y in enumerate(b, 1):
                row.append(min(row[-1] + 1, last[j] + 1, last[j - 1] + (x != y)))
        return row[-1]

    lexicon = toxicity.FuzzyLexicon({"idiot": False, "moron": False, "scum": False, "zzyyx": True})
    rng = random.Random(1)
    words = ["idiot", "idiott", "iidot", "diot", "idi0t", "scum", "scu", "zzyyxabc", "zzyya", ""]
    words += ["".join(rng.choice("idotmrn") for _ in range(rng.randrange(3, 8))) for _ in range(3000)]
    for w in words:
        want = min([(distance(w, t), t) for t in ("idiot", "moron")] + ([(0, "scum")] if w == "scum" else []) + ([(0, "zzyyx")] if w.startswith("zzyyx") else []))
        got = lexicon.match(w)
        assert (got is None) == (want[0] > 1), w
        assert got is None or got[1] == want[0], w


def test_walks_along_the_trie_equal_the_automaton():
    """Swapped, doubled, lost and extra letters; shared beginnings, terms within terms, other alphabets."""
    rng = random.Random(3)
    terms = ["idiot", "idioten", "idiotische", "idiotisches", "pathetic", "scum", "schlampe", "ünnütz", "aaaaaaaaa", "stem", "worthless"]
    for swaps in (False, True):
        lexicon = toxicity.FuzzyLexicon([(t, False) for t in terms] + [("stemm", True)], swaps)
        words = set(terms) | {"stemmed", "a", "x" * 80}
        for _ in range(6000):
            w = list(rng.choice(terms))
            for _ in range(rng.randrange(4)):
                i = rng.randrange(len(w))
                w[i : i + 1] = rng.choice([[], [w[i], rng.choice("aeist")], [rng.choice("diotsü")], w[i : i + 1] * 2, ["q", "q"]])
                if rng.random() < 0.4 and i + 1 < len(w):
                    w[i], w[i + 1] = w[i + 1], w[i]
                w = w or ["a"]
            words.add("".join(w))
        words = sorted(words)
        for w, got in zip(words, lexicon.match_all(words), strict=True):
            assert got == lexicon.match(w), (swaps, w)


def test_toxicity_on_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    labels = spark.read.parquet(f"{d}/labels.parquet")
    got = toxicity.op4_toxicity(spark, d).join(labels, "doc_id").where("held_out").collect()
    hit = sum(r["predicted"] == r["toxic"] for r in got) / len(got)
    assert hit > 0.95


def test_toxicity_without_labels(spark, hostile):
    none = spark.createDataFrame([], "doc_id bigint, toxic int")
    model = toxicity.fit(hostile[1], none)
    insult, empty = model.scores(["you idiot, you m0ron", ""])
    assert insult > empty
    assert toxicity.score(hostile[1], model, ["doc_id"]).count() == len(hostile[0])
    assert toxicity.score(hostile[1].limit(0), model, ["doc_id"]).count() == 0
    one = spark.createDataFrame([(5, 1), (6, None), (None, 0)], "doc_id bigint, toxic int")
    assert toxicity.fit(hostile[1], one).scores([""]) == [empty]


def test_toxicity_sample_is_of_labels(spark, hostile):
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)] + [(5, 1), (7, None), (None, 1), (9, 3)], "doc_id bigint, toxic int")
    counts, texts = toxicity.sampled(hostile[1].withColumn("toxic", F.lit("clash")), labels, 1000)
    assert counts == {0: 20, 1: 21}
    want = {(i, t): i % 2 for i, t, *_ in hostile[0] if i is not None and t is not None}
    assert sorted(texts) == sorted((t, label) for (_, t), label in want.items())
    assert len(toxicity.sampled(hostile[1], labels, 2)[1]) < len(texts)


def test_toxicity_learned_terms_match_misspelled(spark):
    rng = random.Random(3)
    fill = ["".join(rng.choice("abcdefgh") for _ in range(4)) for _ in range(60)]
    plants = {"stupid": ["stoopid", "stuipd"], "worthless": ["wrothless", "wortlhes"], "pathetic": ["pahtetic"], "disgusting": ["digsusting"], "idiot": ["idoit"], "blorvant": ["bolrvant", "blorvamt"]}

    def text(*words):
        parts = rng.sample(fill, 8) + list(words)
        rng.shuffle(parts)
        return " ".join(parts)

    rows = [(text("you", w), 1) for w in plants for _ in range(20)] + [(text("you", "blorvand"), 0) for _ in range(40)] + [(text(), 0) for _ in range(200)]
    docs = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(rows)], "doc_id bigint, text string")
    model = toxicity.fit(docs, spark.createDataFrame([(i, y) for i, (_, y) in enumerate(rows)], "doc_id bigint, toxic int"))
    for term, wrong in plants.items():
        assert model.lexicon.match(term)[1] == 0
        assert [model.lexicon.match(w) and model.lexicon.match(w)[0] for w in wrong] == [term] * len(wrong)
    assert not any(model.measures(["you blorvand here"])[0])  # an ordinary word, though one letter away
    told = [text("you", w) for wrong in plants.values() for w in wrong]
    fresh = spark.createDataFrame(list(enumerate(told + [text() for _ in range(20)])), "doc_id bigint, text string")
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score(fresh, model, ["doc_id"]).collect()}
    assert [got[i] for i in range(len(got))] == [1] * len(told) + [0] * 20


def test_packing_round_trip(spark, hostile):
    from tokenizers import Tokenizer

    rows, docs = hostile
    t = Tokenizer.from_file(packing.tokenizer_path())
    got = packing.pack(packing.pieces(docs, with_ids=True)).collect()
    ids = collections.defaultdict(list)
    for r in sorted(got, key=lambda r: r["start"]):
        if r["doc_id"] is not None:
            ids[r["doc_id"]].append(r)
    for i, text, *_ in rows:
        if i is not None and i != 5:
            want = [*t.encode(text or "", add_special_tokens=False).ids, 0]
            assert b"".join(bytes(r["ids"]) for r in ids[i]) == np.array(want, "<u4").tobytes()
            assert [r["start"] for r in ids[i]] == list(range(0, len(want), 2048))
    bins = collections.defaultdict(list)
    for r in got:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048


def test_best_two_fit_beats_greedy():
    lengths = np.array([6, 3, 2, 2, 5, 4, 7, 3])
    bins, _ = packing.place(lengths, 10)
    load = np.bincount(bins, lengths)
    assert load.max() <= 10 and len(load) == 4
    # 7 + 2 leaves a gap of 1; giving back the 2 lets 1 and 2 fill it: nothing is lost
    assert packing.fill_bins(np.bincount([7, 2, 2, 1], minlength=11), 10)[0][0] == [7, 2, 1]


def best_two_fit_plain(lengths, capacity):
    """Bins by trying every unpacked piece and every pair of them."""
    pool, bins = sorted(lengths), []
    while pool:
        content, gap = [], capacity
        while fits := [x for x in pool if x <= gap]:
            content.append(fits[-1])
            pool.remove(fits[-1])
            gap -= fits[-1]
        room = gap + content[-1]
        pairs = [(x + y, -x, y) for i, x in enumerate(pool) for y in pool[i + 1 :] if content[-1] < x + y <= room]
        if gap and len(content) > 1 and pairs:
            total, x, y = max(pairs)
            pool.append(content[-1])
            content[-1:] = [y, -x]
            pool.remove(y)
            pool.remove(-x)
            pool.sort()
        bins.append(content)
    return bins


def test_bins_equal_best_two_fit_by_trying_all():
    rng = random.Random(11)
    for _ in range(300):
        capacity = rng.choice([5, 10, 37, 100])
        lengths = [rng.randint(1, rng.choice([capacity, capacity // 3 + 1])) for _ in range(rng.randint(1, 40))]
        got = [c for content, times in packing.fill_bins(np.bincount(lengths, minlength=capacity + 1), capacity) for c in [content] * times]
        assert got == best_two_fit_plain(lengths, capacity)


def test_words_split_from_marks_keep_their_ids():
    w = packing.WordIds(packing.tokenizer_path())
    for x in ["Don't STOP. a… b….,. É. it's!! x'S <|endoftext|> ﬁ", "İstanbul ΑΣ 👍🏽. \x1c q \x85r ,,,, a,b. 12.5%"]:
        want = w.tokenizer.encode(x, add_special_tokens=False).ids
        assert w.texts_ids([x.encode()]) == [np.array(want, "<u4").tobytes()]


def test_ids_are_those_of_the_tokenizer_as_loaded():
    from tokenizers import Tokenizer

    plain, w = Tokenizer.from_file(packing.tokenizer_path()), packing.WordIds(packing.tokenizer_path())
    texts = ["TEKELİ.", "İİ!! a.", "a <|endoftext|> b", "A.<|startoftext|>B <|ENDOFTEXT|>", "<|ENDOFTEXT|> C.", "<|endoftext|", "\u0958. \ufb1d, x\u0958!"]
    letters = [chr(c) for c in range(0x80, 0x30000) if chr(c).isalpha()]
    texts += [" ".join(f"a{c}. {c}!," for c in letters[i : i + 500]) for i in range(0, len(letters), 500)]
    got = w.texts_ids([x.encode() for x in texts])
    wrong = [x[:40] for x, ids in zip(texts, got, strict=True) if ids != np.array(plain.encode(x, add_special_tokens=False).ids, "<u4").tobytes()]
    assert not wrong


def test_gif_round_trip(spark, hostile):
    writer = gif.LzwWriter()
    for data in (b"", b"a", bytes(64 * 9000), random.Random(2).randbytes(64 * 700), b"abc" * 50_000):
        data = gif.padded(data)
        assert b"".join(f.indices for f in gif.decode(gif.encode(data, writer))) == data
    long = spark.createDataFrame([(99, "é long " * 90_000)], "doc_id bigint, text string")  # several frames
    docs = hostile[1].select("doc_id", "text").unionByName(long)
    files = gif.stored(docs).cache()
    got = gif.read_back(gif.with_frames(files)).collect()
    stored = {r["data"]: r for r in files.collect()}
    want = []
    for i, t in [(r[0], r[1]) for r in hostile[0]] + [(99, "é long " * 90_000)]:
        raw = (t or "").encode()
        pad = gif.padded(raw)
        file = gif.encode(pad, writer)
        assert file in stored
        screens, screen = [], np.zeros(0, np.uint8)
        for at in range(0, len(pad), 64 * 4096):
            block = np.frombuffer(pad[at : at + 64 * 4096], np.uint8)
            screen = block if len(block) >= len(screen) else np.concatenate([block, screen[len(block) :]])
            screens.append(screen)
        bars = "/".join(map(str, sum(np.bincount(x >> 5, minlength=8) for x in screens)))
        feature = f"frames={len(screens)};centiseconds={4 * len(screens)};red={bars};green={bars};blue={bars}"
        want.append((i, len(raw), len(pad), hashlib.sha256(pad).hexdigest(), zlib.crc32(pad[-64:]), len(file), hashlib.sha256(file).hexdigest(), feature))
    key = lambda r: (r[0] is None, r[0] or 0, r[1])
    assert sorted(map(tuple, got), key=key) == sorted(want, key=key)
    assert gif.with_frames(files.limit(0)).count() == 0
    for broken in (b"", b"GIF89a", b"GIF89a" + bytes(20)):
        with pytest.raises(ValueError):
            gif.decode(broken)


def test_gif_palette_disposal_and_transparency(spark):
    """2x2 screen: red; then one blue pixel that is restored; then a frame with a see-through pixel."""
    palette = bytes([255, 0, 0, 0, 0, 255, 0, 255, 0, 9, 9, 9])

    def frame(x, y, w, h, indices, disposal, clear=None, delay=5):
        flags = disposal << 2 | (clear is not None)
        writer = gif.LzwWriter(2)
        stream = writer.encode(bytes(indices))
        return b"\x21\xf9\x04" + bytes([flags, delay, 0, clear or 0, 0]) + b"\x2c" + np.array([x, y, w, h], "<u2").tobytes() + b"\0\x02" + bytes([len(stream)]) + stream + b"\0"

    data = b"GIF89a" + np.array([2, 2], "<u2").tobytes() + bytes([0x81, 0, 0]) + palette
    data += frame(0, 0, 2, 2, [0] * 4, 1) + frame(0, 0, 1, 1, [1], 3) + frame(0, 0, 2, 1, [3, 2], 1, clear=3) + b"\x3b"
    frames = gif.decode(data)
    assert [f.rgb.reshape(4, 3).tolist() for f in frames] == [[[255, 0, 0]] * 4, [[0, 0, 255], *[[255, 0, 0]] * 3], [[255, 0, 0], [0, 255, 0], [255, 0, 0], [255, 0, 0]]]
    rows = gif.media_rows(spark.createDataFrame([(1, bytearray(data))], "media_id bigint, data binary")).collect()
    assert [r["starts"] for r in rows] == [0, 5, 10] and rows[0]["red"][7] == 4
    assert bytes(rows[1]["shown"]) == bytes([0, 0, 255]) and bytes(rows[2]["shown"]) == bytes([255, 0, 0, 0, 255, 0])
    with pytest.raises(ValueError, match="palette"):
        gif.decode(data[:10] + b"\0" + data[11:13] + data[25:])


def repeats_plain(rows, length):
    seen = collections.Counter()
    for _, t, *_ in rows:
        b = (t or "").encode()
        seen.update(b[p : p + length] for p in range(len(b) - length + 1))
    out = []
    for i, t, *_ in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                gone[p : p + length] = b"\1" * length
        spans = len(re.findall(b"\1+", gone))
        out.append((i, len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    return out


def test_repeats(spark, hostile):
    rows, docs = hostile
    got = [tuple(r) for r in repeats.removals(docs).collect()]
    key = lambda r: (r[0] is None, r[0] or 0, r[1])
    assert sorted(got, key=key) == sorted(repeats_plain(rows, 200), key=key)
    assert repeats.removals(docs.limit(0)).count() == 0
    few = [r for r in rows if len(r[1] or "") < 3000]
    got = [tuple(r) for r in repeats.removals_by_doubling(spark.createDataFrame(few, DOCS)).collect()]
    assert sorted(got, key=key) == sorted(repeats_plain(few, 200), key=key)
    got = [tuple(r) for r in repeats.removals_by_doubling(spark.createDataFrame(few, DOCS), 90, 20).collect()]
    assert sorted(got, key=key) == sorted(repeats_plain(few, 90), key=key)


def test_repeats_in_parts(spark, monkeypatch):
    """Texts beyond the size that is handled at once."""
    monkeypatch.setattr(repeats, "PART", 1500)
    rng = random.Random(8)
    passage = "".join(rng.choice("abcdef gh") for _ in range(260))
    parts = ["".join(rng.choice("ijklmn op") for _ in range(n)) for n in (1490, 1400, 4000, 700)]
    texts = [parts[0] + passage + parts[1], parts[2] + passage[:230] + parts[3] + passage, passage, parts[3][:300], "\u00e9" * 5000]
    rows = [(i, t, None, None, 0) for i, t in enumerate(texts)]
    got = [tuple(r) for r in repeats.removals(spark.createDataFrame(rows, DOCS).coalesce(1)).collect()]
    assert sorted(got) == sorted(repeats_plain(rows, 200))


def test_digests_that_share_a_part_are_told_apart(spark):
    shas = ["ab" * 32, "ab" * 8 + "cd" * 24, "ab" * 8 + "cd" * 8 + "ef" * 16, "01" * 32]
    texts = spark.createDataFrame([(x,) for x in shas], "sha string")
    uid, named = repeats.named_apart(texts)
    assert named.select("uid").distinct().count() == 4
    assert sorted(r[0] for r in texts.select(uid).collect()) == sorted(r["uid"] for r in named.collect())


def test_ledger_scans_only_what_is_new(spark, hostile):
    path = scratch(spark, "ledger-test")
    docs = spark.createDataFrame([(1, 'token = "abcdefghijkl0123"'), (2, "x"), (3, "x"), (4, None)], "doc_id bigint, text string")
    assert secrets.scan(docs, path).count() == 4
    assert secrets.open_ledger(spark, path).count() == 3  # equal texts are one blob
    more = docs.unionByName(spark.createDataFrame([(5, "AKIA" + "Z" * 16)], "doc_id bigint, text string"))
    found = {r["doc_id"]: r for r in secrets.digest(secrets.scan(more, path)).collect()}
    assert secrets.open_ledger(spark, path).count() == 4
    assert found[1]["n_assign"] == 1 and found[5]["n_access"] == 1 and found[4]["spans"] == ""
    newer = (*secrets.RULES, secrets.Rule("xs", "x+", 0, 1))
    assert {r["doc_id"]: len(r["found"]) for r in secrets.scan(more, path, newer).collect()}[2] == 1
    assert secrets.open_ledger(spark, path).count() == 8  # one row a blob for the new rule
    assert secrets.scan(hostile[1]).count() == len(hostile[0])


def test_redaction(spark):
    docs = spark.createDataFrame([(1, 'é token = "abcdefghijkl0123" and deadbeefdeadbeef', 5), (2, "plain", 5), (3, None, None)], "doc_id bigint, text string, n_chars bigint")
    got = {r["doc_id"]: r["text"] for r in secrets.redacted(docs).collect()}
    assert got == {1: 'é [secret]" and [secret]', 2: "plain", 3: None}


def test_warc(spark, monkeypatch):
    monkeypatch.setattr(zipfile, "ZIP64_LIMIT", 40)  # every archive gets ZIP64 records
    html = ["<p>a</p>", None, "", "<p>a</p>", "é" * 5000, None]
    pages = spark.createDataFrame([(i, f"http://x/{i}", h) for i, h in enumerate(html)], "page_id bigint, url string, html string")
    folder = scratch(spark, "warc-test")
    manifest = warc_zip.write(warc_zip.with_first(pages), folder)
    got = {r["page_id"]: r for r in warc_zip.read(manifest, folder).collect()}
    first = {}
    for i, h in enumerate(html):
        b = (h or "").encode()
        first.setdefault(b, i)
        r = got[i]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(b), base64.b32encode(hashlib.sha1(b).digest()).decode())
        assert (r["record_type"], r["refers_to"]) == (("response", None) if first[b] == i else ("revisit", first[b]))
    assert warc_zip.read(warc_zip.write(warc_zip.with_first(pages.limit(0)), folder), folder).count() == 0


def test_zip64_directory(tmp_path, monkeypatch):
    monkeypatch.setattr(zipfile, "ZIP64_LIMIT", 20)
    monkeypatch.setattr(zipfile, "ZIP_FILECOUNT_LIMIT", 1)
    with zipfile.ZipFile(tmp_path / "a.zip", "w") as z:
        z.writestr("first", b"x" * 100)
        z.writestr("second", b"y" * 50)
    data = (tmp_path / "a.zip").read_bytes()
    assert b"PK\6\6" in data
    read = lambda at, n: data[at : at + n]
    members = {m.name: m for m in warc_zip.directory(read, len(data))}
    at = warc_zip.content_at(read, members["second"])
    assert data[at : at + members["second"].size] == b"y" * 50


def test_quality(spark, hostile):
    rows, docs = hostile
    more = [(50 + i, t, None, None, 0) for i, t in enumerate(["#*$ %&| <> " * 30, "- a line of a list\n" * 30, "... so on …\n" * 25, "1 22 333 4444. " * 20, "w" * 500 + " a" * 30, "\n".join(f"- {i} item of {i * 7} all told" for i in range(25))])]
    rows, docs = rows + more, docs.unionByName(spark.createDataFrame(more, DOCS))
    got = quality.judge(docs).collect()
    want = []
    for i, t, *_ in rows:
        text = t or ""
        words = WORD.findall(text)
        grams = collections.Counter(tuple(words[j : j + 8]) for j in range(len(words) - 7))
        covered = {k for j in range(len(words) - 7) if grams[tuple(words[j : j + 8])] > 1 for k in range(j, j + 8)}
        lines = [x for x in text.split("\n") if WORD.search(x)]
        chars, symbols, dup = sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines))
        base = len(words) < 20 or 100 * len(covered) > 30 * len(words)
        solid = "".join(words).encode()
        odd = [not 2 * len(words) <= chars <= 20 * len(words), symbols > len(words), 2 * dup > text.count("\n") + 1]
        odd.append(2 * sum(33 <= c < 127 and not chr(c).isalpha() for c in solid) > len(solid))
        odd.append(max((len(w.encode()) for w in words), default=0) > 400)
        odd.append(sum(x.strip()[0] in "-*•●▪‣" for x in lines) > 0.9 * max(1, len(lines)))
        odd.append(sum(x.strip().endswith(("...", "…")) for x in lines) > 0.3 * max(1, len(lines)))
        want.append((i, len(words), chars, symbols, dup, len(covered), not (base or any(odd))))
    key = lambda r: (r[0] is None, r[0] or 0, r)
    assert sorted((tuple(r)[:-1] for r in got), key=key) == sorted(want, key=key)
    assert all((r["rejected_by"] is None) == r["kept"] for r in got)
    assert {"few_words", "repeated_words"} < {r["rejected_by"] for r in got}
    assert quality.judge(docs.limit(0)).count() == 0
    assert sorted(map(str, got)) == sorted(map(str, quality.judge(docs.repartition(5)).collect()))


def test_query_base_failed_is_the_base_rules(spark, tmp_path, hostile):
    hostile[1].write.parquet(str(tmp_path / "documents.parquet"))
    got = quality.op10_quality(spark, str(tmp_path)).collect()
    texts = {i: t for i, t, *_ in hostile[0]}
    for r in got:
        if r["doc_id"] is not None:
            doc = quality.Document((texts[r["doc_id"]] or "").encode())
            assert r["base_failed"] == any(x.rejects(doc) for x in quality.BASE)


def test_cascade_orders_by_rejection_per_cost(spark):
    docs = spark.createDataFrame([(i, "a - b " * 30) for i in range(5)], "doc_id bigint, text string")
    cheap = quality.Rule("cheap", lambda d: d.longest_word > 0 and d.n_words > 2)
    dear = quality.Rule("dear", lambda d: d.n_repeat_words > 2)
    vain = quality.Rule("vain", lambda d: d.n_lines > 900)
    told = quality.estimate(docs, (vain, dear, cheap))
    assert [r.name for r in quality.ordered(told)] == ["cheap", "dear", "vain"]
    assert [(e.cost, e.selectivity) for e in told] == [(180, 0.0), (180 + 8 * 90, 1.0), (180 + 90, 1.0)]


def test_rejected_documents_never_compute_later_measures():
    doc = quality.Document(b"few words")
    assert quality.first_rejection(doc, quality.BASE + quality.FURTHER) == "few_words"
    assert doc.computed == {"words", "n_words"}
    assert quality.first_rejection(doc, ()) is None and doc.computed == {"words", "n_words"}


def test_pipeline_stages(spark):
    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns = docs.columns
    ids = {r["doc_id"] for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, d).cache()
        assert docs.columns == columns, name
        now = {r["doc_id"] for r in docs.collect()}
        assert now and now <= ids
        ids = now
    packed = corpus_pipeline.pack(spark, docs, d)
    assert packed.where("piece = 0").count() == docs.count()


def test_pipeline_stages_on_hostile_rows(spark, hostile):
    """Nulls, repeated rows, no rows, and extra columns named as columns inside the operators are."""
    import corpus_pipeline

    rows, docs = hostile
    extra = ["position", "size", "copies", "target", "score", "lang_pred", "node", "component", "kept", "__row", "__blob", "__found", "__gone", "blob", "found", "a.b", "piece", "start"]
    wide = docs.select("*", *[F.when(F.col("doc_id") > 3, F.lit(7)).alias(c) for c in extra]).cache()
    plain = {"language", "secrets"}
    for name, stage in corpus_pipeline.STAGES[:4]:
        got = stage(spark, wide, "")
        assert got.columns == wide.columns, name
        assert got.schema.simpleString() == wide.schema.simpleString(), name
        kept = collections.Counter(tuple(r) for r in got.collect())
        if name in plain:  # nothing is repeated here, and only the one text that is all hex digits is changed
            assert {r[0] for r in kept - collections.Counter(tuple(r) for r in wide.collect())} == ({11} if name == "secrets" else set()), name
        if name == "near_dedup":
            ids = [r[0] for r in rows if r[0] is not None]
            sets, roots = linked_plain([r[1] for r in rows if r[0] is not None], 5, 80)
            want = {i for i, root in zip(ids, roots, strict=True) if ids[root] == i}
            assert {r[0] for r in kept if r[0] is not None} == want
            assert sum(n for r, n in kept.items() if r[0] is None) == sum(r[0] is None for r in rows)
        if name == "secrets":
            assert sum(kept.values()) == len(rows)
        assert stage(spark, wide.limit(0), "").count() == 0
    assert corpus_pipeline.pack(spark, wide, "").where("piece = 0").count() == len(rows)
    assert corpus_pipeline.pack(spark, wide.limit(0), "").count() == 0
