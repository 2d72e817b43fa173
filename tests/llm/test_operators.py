"""The training-data operators against brute force, and their edge cases."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from crestjoin.llm import decontam, linejoin, linkrank, mixing_lm, mixture, nearjoin, pseudonyms, quality, repeats, unithash

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def prose(seed, n):
    rnd = random.Random(seed)
    words = ["".join(rnd.choice("abcdefghiklmnoprstu") for _ in range(rnd.randint(2, 8))) for _ in range(400)]
    return " ".join(rnd.choice(words) for _ in range(n))


def corpus():
    """Prose, exact and near copies, repeated lines, shared passages, symbols, empty, null and very long texts."""
    texts = [prose(i, 60 + 7 * i) for i in range(14)]
    texts += [texts[0], texts[1] + " tail", texts[2].upper(), prose(2, 74).replace(" a", " b"), "", None, "one", "Two words", "x " * 40, "\n".join([texts[3][:80], texts[3][:80], texts[4][:90]])]
    passage = prose(99, 70)
    texts += [prose(50, 30) + " " + passage + " " + prose(51, 20), prose(52, 10) + " " + passage + ". " + prose(53, 9), "ünï cödé " * 30, "a" * 700, prose(60, 9000), texts[5] + "\n" + texts[5]]
    return [(i, t) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    # an extra column with a name that the operators use themselves
    return spark.createDataFrame([(i, t, "a", i) for i, t in corpus()], "doc_id long, text string, node string, size int").repartition(3).cache()


def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string")


def test_quality(spark, docs):
    got = {r.doc_id: r for r in quality.quality(docs).collect()}
    for i, t in corpus():
        t = t or ""
        w = WORD.findall(t)
        grams = Counter(tuple(w[a : a + 5]) for a in range(len(w) - 4))
        marked = {a + j for a in range(len(w) - 4) if grams[tuple(w[a : a + 5])] > 1 for j in range(5)}
        lines = [x for x in t.split("\n") if WORD.search(x)]
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t))
        assert (r.n_dup_lines, r.n_repeat_words) == (len(lines) - len(set(lines)), len(marked))
        assert r.base_failed == (len(w) < 10 or 100 * len(marked) > 20 * len(w)) and not (r.base_failed and r.kept)
    assert got[3].kept and not got[18].kept
    assert quality.quality(empty(spark)).count() == 0
    assert {r.doc_id for r in quality.passing(docs).collect()} == {i for i, r in got.items() if r.kept}


def test_compression_bands_reject_both_ends():
    import zstandard

    press = zstandard.ZstdCompressor(level=3)
    noise = np.random.default_rng(0).integers(0, 256, 4000, dtype=np.uint8).tobytes()
    assert quality.bands(noise, press)[3] == "incompressible" and quality.bands(b"again " * 900, press)[3] == "repetitive"
    assert quality.bands(prose(1, 900).encode(), press)[3] == "pass" and quality.bands(b"", press)[3] == "empty"


def test_near_duplicates(spark, docs):
    sets = {}
    for i, t in corpus():
        w = WORD.findall((t or "").translate(LOWER))
        sets[i] = set(zip(w, w[1:])) if len(w) > 1 else {tuple(w)} if w else set()
    parent = {i: i for i in sets}

    def find(a):
        return a if parent[a] == a else find(parent[a])

    for i in sets:
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    for r in nearjoin.near_duplicates(docs, 2).collect():
        assert (r.n_shingles, r.component_id, r.kept) == (len(sets[r.doc_id]), find(r.doc_id), find(r.doc_id) == r.doc_id)
    assert nearjoin.near_duplicates(empty(spark), 2).count() == 0
    depth, trees = nearjoin.shape(10**9, 0.8)
    assert (1 - 0.8**depth) ** trees <= nearjoin.MISS


def windows_covered(strings, length):
    seen = Counter(s[i : i + length] for s in strings for i in range(len(s) - length + 1))
    out = []
    for s in strings:
        m = np.zeros(len(s), bool)
        for i in range(len(s) - length + 1):
            if seen[s[i : i + length]] > 1:
                m[i : i + length] = True
        out.append(m)
    return out


def test_suffix_array_kernel():
    for seed in range(150):
        rnd = random.Random(seed)
        length = rnd.choice([3, 8, 20])
        strings = [bytes(rnd.choice(b"ab" if seed % 2 else b"abcd") for _ in range(rnd.randint(1, 80))) for _ in range(rnd.randint(1, 5))]
        text, ends = np.frombuffer(b"".join(strings), np.uint8), np.cumsum([len(s) for s in strings])
        assert (repeats.covered(text, ends, length) == np.concatenate(windows_covered(strings, length))).all()
        for n, starts in repeats.maximal_repeats(text, ends, length):
            assert len({text[p : p + n].tobytes() for p in starts}) == 1 and len(starts) > 1


@pytest.mark.parametrize("hot", [4096, 3])
def test_byte_repeats(spark, docs, monkeypatch, hot):
    monkeypatch.setattr(repeats, "HOT_SEGMENTS", hot)
    strings = [(t or "").encode() for _, t in corpus()]
    masks = windows_covered(strings, 200)
    for r in repeats.remove_repeats(docs).collect():
        raw, mask = strings[r.doc_id], masks[r.doc_id]
        kept = np.frombuffer(raw, np.uint8)[~mask].tobytes()
        assert (r.n_bytes, r.n_removed, r.n_spans) == (len(raw), int(mask.sum()), int((np.diff(mask.astype(int), prepend=0) == 1).sum()))
        assert bytes(r.kept) == kept and r.kept_sha256 == hashlib.sha256(kept).hexdigest()
        assert sum(s.stop - s.start for s in r.spans) == r.n_removed
    assert repeats.remove_repeats(empty(spark)).count() == 0


def test_unit_hashing(spark, docs):
    seen, want = set(), {}
    for i, t in corpus():
        raw, at, units = (t or "").encode(), 0, set()
        for line in re.findall(rb"[^\n]*\n|[^\n]+$", raw):
            units.add((at, at + len(line)))
            begin = at
            for m in re.finditer(rb"[.!?] ", line):
                # the space opens the next sentence's words only; it belongs to the one before
                units.add((begin, at + m.end()))
                begin = at + m.end()
            if begin < at + len(line):
                units.add((begin, at + len(line)))
            at += len(line)
        gone = np.zeros(len(raw), bool)
        for a, b in sorted(units):
            w = tuple(re.findall(rb"[0-9a-z\x80-\xff]+", raw[a:b].lower()))
            if len(w) >= 5:
                gone[a:b] |= w in seen
                seen.add(w)
        want[i] = np.frombuffer(raw, np.uint8)[~gone].tobytes()
    for r in unithash.remove_units(docs, 5).collect():
        assert bytes(r.kept) == want[r.doc_id], r.doc_id
    assert unithash.remove_units(empty(spark)).count() == 0


def doublings(n):
    """Two mirrored sequences of two letters that polynomial hashes modulo a power of two can't tell apart."""
    s = [0]
    while len(s) < n:
        s += [1 - x for x in s]
    return s, [1 - x for x in s]


def test_hashes_tell_mirrored_doublings_apart(spark):
    import pyarrow as pa

    from crestjoin.llm import textkernel as tk

    x, y = (" ".join("foo" if c else "bar" for c in s) for s in doublings(1024))
    pair = spark.createDataFrame([(1, x), (2, y)], "doc_id long, text string")
    assert all(r.n_removed == 0 for r in unithash.remove_units(pair).collect())
    x, y = ("".join("a" if c else "b" for c in s) for s in doublings(2048))
    for lower in (False, True):
        a, b = tk.Words(*tk.layout(pa.array([x + " " + y]))).hashes(lower)
        assert a != b
    sizes, d = [len(x)] * 2, np.frombuffer((x + y).encode(), np.uint8)
    assert len({tuple(r) for r in repeats.digests(d, np.array([0, len(x)]), np.array(sizes))}) == 2


def test_line_join(spark, docs, duck):
    lines, gone = [], {}
    for i, t in corpus():
        gone[i] = []
        for n, line in enumerate((t or "").split("\n")) if t is not None else ():
            words = {w for w in WORD.findall(line.lower())}
            if words and any(5 * len(words & o) >= 4 * len(words | o) for o in lines):
                gone[i].append(n)
            lines += [words] if words else []
    for r in linejoin.remove_lines(docs).collect():
        assert list(r.removed_lines) == gone[r.doc_id]
        t = dict(corpus())[r.doc_id]
        assert r.text == (None if t is None else "\n".join(x for n, x in enumerate(t.split("\n")) if n not in gone[r.doc_id]))
    assert linejoin.remove_lines(empty(spark)).count() == 0


def shuffled_rows(spark) -> dict[int, int]:
    jvm = spark._jvm
    stages = spark._jsc.sc().statusStore().stageList(None, False, False, spark._sc._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
    return {stages.apply(i).stageId(): stages.apply(i).shuffleWriteRecords() for i in range(stages.size())}


def test_lines_meet_in_shares(spark):
    rnd = random.Random(8)
    rows = [[" ".join(f"w{rnd.randrange(20000)}" for _ in range(30)) for _ in range(6)] for _ in range(150)]
    for i in range(10, 150, 10):  # near-copies, by words of each share
        rows[i][2] = " ".join([f"x{i}", *rows[i - 10][1].split()[1:]])
    docs = spark.createDataFrame([(i, "\n".join(r)) for i, r in enumerate(rows)], "doc_id long, text string").repartition(2)
    before, least = shuffled_rows(spark), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    assert {(r.doc_id, line) for r in linejoin.remove_lines(docs).collect() for line in r.removed_lines} == {(i, 2) for i in range(10, 150, 10)}
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", least)
    written = sorted(n for stage, n in shuffled_rows(spark).items() if stage not in before)
    assert written[-2] < 5 * 900, written[-6:]  # after the word counts, no stage sends all of the seven words that a line looks with


def test_decontamination(spark, docs):
    texts = dict(corpus())
    item = " ".join(texts[6].split()[10:50])
    broken = item.split()
    broken[13] = "changed"
    bench = spark.createDataFrame([(1, item), (2, prose(777, 40)), (3, ""), (4, None), (5, " ".join(broken)), (6, "six words that are nowhere else"), (7, texts[0].split()[0]), (8, None)], "item_id long, text string")
    got = {r.doc_id: r for r in decontam.decontaminate(docs, bench).collect()}
    assert [i for i, r in got.items() if r.contaminated] == [6] and list(got[6].items) == [1, 5] and got[6].longest_overlap == 40
    assert all(r.kept != r.contaminated for r in got.values()) and len(got) == len(texts)
    assert decontam.decontaminate(empty(spark), bench).count() == 0 and decontam.decontaminate(docs.unionByName(docs), bench).filter("contaminated").select("doc_id").distinct().count() == 1
    assert decontam.decontaminate(docs, bench.limit(0)).filter("contaminated").count() == 0


def test_decontamination_with_changes_near_the_ends(spark):
    rnd = random.Random(5)
    item = [f"w{i}" for i in range(15)]
    texts = []
    for at in range(15):
        copy = [*item]
        copy[at] = "changed"
        texts.append((at, " ".join([*prose(at, 20).split(), *copy, *prose(50 + at, 20).split()])))
    texts.append((99, " ".join([*prose(98, 20).split(), *item[:9], *prose(99, 20).split()])))  # too little of it
    bench = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    got = {r.doc_id: r for r in decontam.decontaminate(spark.createDataFrame(texts, "doc_id long, text string"), bench).collect()}
    assert [i for i, r in got.items() if r.kept] == [99] and all(r.longest_overlap == 15 for i, r in got.items() if i != 99)
    for _ in range(200):
        same = np.array([rnd.random() < 0.8 for _ in range(rnd.randint(1, 30))])
        start, stop, equal = decontam.longest_stretch(same)
        lengths = [b - a for a in range(len(same)) for b in range(a + 1, len(same) + 1) if 5 * same[a:b].sum() >= 4 * (b - a)]
        assert stop - start == max(lengths, default=0) and equal == same[start:stop].sum() and 5 * equal >= 4 * (stop - start)


def test_language_model(spark, docs):
    held = {i: zlib.crc32(str(i).encode()) % 5 == 1 for i, _ in corpus()}
    tokens = {i: [*WORD.findall((t or "").translate(LOWER)), None] for i, t in corpus()}
    counts = Counter(w for i, ws in tokens.items() if not held[i] for w in ws)
    n, v = sum(counts.values()), len(counts)
    rows = mixing_lm.score(docs).collect()
    for r in rows:
        base = sum(math.log10((counts[w] + 0.5) / (n + 0.5 * (v + 1))) for w in tokens[r.doc_id])
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[r.doc_id], len(tokens[r.doc_id]), sum(counts[w] > 0 for w in tokens[r.doc_id]), n)
        assert r.base_score == pytest.approx(base) and r.score < 0
    assert mixing_lm.score(empty(spark)).count() == 0
    # a code: the probabilities of all continuations sum to one, so known words must cost less than unknown ones
    by = {r.doc_id: r for r in rows}
    assert by[5].bits_per_byte < 8


def test_gate_weights_are_fitted(spark, monkeypatch):
    # short texts in which every third word follows from the word before
    rnd, rows = random.Random(3), []
    for i in range(400):
        words = []
        while len(words) < 36:
            a = rnd.randrange(60)
            words += [f"a{a}", f"b{a}", f"c{rnd.randrange(60)}"]
        rows.append((i, " ".join(words)))
    texts = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    held = [r for r in mixing_lm.score(texts).collect() if r.held_out]
    assert sum(r.score for r in held) > 0.8 * sum(r.base_score for r in held)  # a third of the words are certain
    line = np.tile(np.linspace(-mixing_lm.REACH, mixing_lm.REACH, mixing_lm.STEPS, dtype=np.float32), (mixing_lm.GATES, 1))
    monkeypatch.setattr(mixing_lm, "fitted_weights", lambda *_: (mixing_lm.first_weights(), line))
    by_hand = [r.score for r in mixing_lm.score(texts).collect() if r.held_out]
    assert sum(r.score for r in held) > sum(by_hand)
    assert mixing_lm.BLOCK <= 64


def test_model_is_unpacked_as_a_stream(spark):
    import pickle
    import tracemalloc

    table = np.random.default_rng(5).integers(0, 4, 16 << 20).astype(np.uint8)
    sent = mixing_lm.Sent(spark, [table])
    assert sent.held.value  # the packed bytes are there before
    open_it = mixing_lm.received if hasattr(mixing_lm, "received") else lambda s: pickle.loads(s.value)
    tracemalloc.start()
    got = open_it(sent)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    sent.unpersist()
    assert (got[0] == table).all() and peak < 1.5 * table.nbytes, peak


def language_model(texts):
    """The parts of a model, counted on the driver."""
    import pickle

    import pyarrow as pa
    import zstandard

    class Sent:
        def __init__(self, value):
            self.value = pickle.dumps(value)

    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts)), pa.int64()), pa.array(texts, pa.string())], names=["doc_id", "text"])
    rows = [r for b in mixing_lm.count_words(iter([batch])) for r in b.to_pylist()]
    words, pairs, byte_counts = Counter(), {}, np.zeros(257, np.int64)
    for r in rows:
        if r["kind"] == 0:
            words[r["key"] % 2**64] += r["n"]
        else:
            byte_counts[r["key"]] += r["n"]
    counted = sorted((r for b in mixing_lm.count_pairs(iter([batch])) for r in b.to_pylist()), key=lambda r: (r["key"] % 2**64, r["next"] % 2**32))
    for r in counted:
        pairs.setdefault(r["key"] % 2**64, Counter())[r["next"] % 2**32] += r["n"]
    hot = {k: n for k, n in words.items() if n > 1}
    codes = mixing_lm.Codes(np.array(list(hot), np.uint64), np.array(list(hot.values())), len(texts), sum(words.values()) - sum(hot.values()), byte_counts, 12)
    # the streamed form, in small batches, against the plain one
    got = [np.zeros(1 << 14, t) for t in (np.uint8, np.uint32, np.uint8, np.uint8)]
    schema = pa.schema([("key", pa.int64()), ("next", pa.int32()), ("n", pa.int64())])
    for b in mixing_lm.best_followers(14)(iter(pa.RecordBatch.from_pylist(counted[i : i + 7], schema) for i in range(0, len(counted), 7))):
        for r in b.to_pylist():
            raw, at = zstandard.ZstdDecompressor().decompress(r["packed"]), 4 * r["n"]
            slot = np.frombuffer(raw[:at], np.uint32)
            for part in got:
                part[slot] = np.frombuffer(raw[at : at + r["n"] * part.itemsize], part.dtype)
                at += r["n"] * part.itemsize
    slots = Counter(k >> 50 for k in pairs)
    for key, follows in pairs.items():
        if slots[key >> 50] == 1:
            assert got[3][key >> 50] == min(255, sum(follows.values())) and got[2][key >> 50] == min(255, max(follows.values())) and follows[int(got[1][key >> 50])] == max(follows.values())
    codes.guesses = tuple(got)
    tables = [np.zeros(n, np.float32) for n in codes.tables()]
    for b in mixing_lm.count_bits(Sent(codes))(iter([batch])):
        for r in b.to_pylist():
            part = np.frombuffer(zstandard.ZstdDecompressor().decompress(r["packed"]), np.int32)
            tables[r["tab"]][r["chunk"] : r["chunk"] + len(part)] += part
    rng = np.random.default_rng(1)
    curve = np.linspace(-mixing_lm.REACH, mixing_lm.REACH, mixing_lm.STEPS) + rng.normal(0, 0.2, (mixing_lm.GATES, mixing_lm.STEPS))
    return batch, (codes, [mixing_lm.log_odds(t[0::2], t[1::2]) for t in tables], mixing_lm.first_weights(), curve.astype(np.float32))


def scalar_score(model, tokens):
    """The score of a single text, one decision after the other."""
    codes, tables, first, curve = model
    _, bit, *slots = (x.tolist() for x in tokens.expand(np.arange(len(tokens.token))))
    before, blocks, done = 0, [], 0
    for n in tokens.bits.tolist():
        blocks += [before // mixing_lm.BLOCK] * n
        before += n
    moved, pending, out = np.zeros((3, 3)), np.zeros((3, 3)), 0.0
    for i, one in enumerate(bit):
        if i and blocks[i] != blocks[i - 1]:
            moved, pending = moved + pending, np.zeros((3, 3))
        x = np.array([float(t[0][s[i]]) for t, s in zip(tables, slots)])
        near, far, kind = int(tables[1][1][slots[1][i]]), int(tables[2][1][slots[2][i]]), int(codes.kind[slots[0][i]])
        gate = kind * 64 + near * 8 + far
        odds = float(np.clip((first[gate] + moved[kind]) @ x, -14, 14))
        way = 1 if one else -1
        pending[kind] += mixing_lm.RATE * way / (1 + math.exp(way * odds)) * x
        if abs(odds) < mixing_lm.REACH:
            place = (odds + mixing_lm.REACH) / (2 * mixing_lm.REACH) * (mixing_lm.STEPS - 1)
            low = int(place)
            high = min(low + 1, mixing_lm.STEPS - 1)
            odds = 0.5 * odds + 0.5 * (curve[gate][low] * (1 - (place - low)) + curve[gate][high] * (place - low))
        out -= math.log10(1 + math.exp(-way * odds))
        done += 1
    return out, done


@pytest.mark.parametrize("chunk", [1 << 19, 700])
def test_scores_equal_one_decision_after_the_other(monkeypatch, chunk):
    import pyarrow as pa

    monkeypatch.setattr(mixing_lm, "CHUNK_BITS", chunk)
    texts = [t for _, t in corpus() if t is None or len(t) < 3000] + ["z" * 700 + " " + prose(1, 30)]
    batch, model = language_model(texts)
    words, _, tokens = mixing_lm.batch_tokens(model[0], batch, False)
    got = mixing_lm.mixed_scores(model, tokens, len(texts))
    assert (tokens.right == 1).any() and (tokens.right == 0).any() and tokens.escaped.any()
    for i in range(len(texts)):
        alone = pa.RecordBatch.from_arrays([batch.column("doc_id").slice(i, 1), batch.column("text").slice(i, 1)], names=["doc_id", "text"])
        want, n = scalar_score(model, mixing_lm.batch_tokens(model[0], alone, False)[2])
        assert got[i] == pytest.approx(want, rel=2e-3) and n == tokens.bits[tokens.doc == i].sum()


def test_huffman_and_mixing_are_a_distribution():
    codes = mixing_lm.Codes(np.array([5, 9], np.uint64), np.array([4, 2]), 3, 1, np.zeros(257, np.int64))
    lengths = np.diff(codes.words["first"])
    assert sum(0.5 ** int(x) for x in lengths) == 1.0 and sum(0.5 ** int(x) for x in np.diff(codes.bytes["first"])) == 1.0


def test_pseudonyms(spark, docs):
    text = 'card 4111 1111 1111 1111, 4111111111111111 on 2024-02-29 or 31.12.1999 / 30.02.2001 call +1 (017) 555-7713 at 97.51.17.173 or 300.1.1.1 ann.b@mail7.example.com token = "49ab8b03847754d938118ecf003181de2dc09b88"'
    rows = spark.createDataFrame([(1, text), (2, "again 4111-1111-1111-1111"), (3, None), (4, "")], "doc_id long, text string")
    got = {r.doc_id: r.text for r in pseudonyms.pseudonymise(rows, "k").collect()}
    digits = [re.sub(r"\D", "", x) for x in re.findall(r"(?<!\d)\d(?:[ -]?\d){15}", got[1] + " " + got[2])]
    assert len(set(digits)) == 1 and digits[0] != "4" + "1" * 15  # equal values stay linked, whatever their separators
    total = sum(int(c) if i % 2 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(digits[0]))
    assert total % 10 == 0
    assert "2024-02-29" not in got[1] and "30.02.2001" in got[1] and "300.1.1.1" in got[1] and "97.51.17.173" not in got[1] and "ann.b@" not in got[1] and "49ab8b" not in got[1] and "555-7713" not in got[1]
    assert got[3] is None and got[4] == ""
    other = {r.doc_id: r.text for r in pseudonyms.pseudonymise(rows, "another").collect()}
    assert other[1] != got[1]
    values = spark.range(2000).selectExpr("id AS doc_id", "concat('+1 (200) 555-', lpad(id, 4, '0')) AS text")
    assert pseudonyms.pseudonymise(values, "k").select("text").distinct().count() == 2000  # a permutation


def test_link_propagation(spark):
    link = lambda *hosts: "".join(f'<a href="http://{h}/x">y</a>' for h in hosts)
    pages = [
        (1, "http://bad.example.com/en/1", ""), (2, "http://friend.example.com/xx/1", link("bad.example.com")), (3, "http://good.net/de/1", link("fine.example.com")), (4, "http://fine.example.com/q", link("good.net")),
        (5, None, None), (6, "no scheme", ""), (7, "http://EXAMPLE.com/en/77?q", ""), (8, "http://a.example.net/de/81#f", None), (9, "http://com/en/", ""), (10, "http://lone.example.org/", '<a href="/own">'),
    ]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    got = {r.page_id: r for r in linkrank.judge(df).collect()}
    assert (got[1].rule, got[1].verdict) == ("com/en/", "block") and (got[7].host, got[7].rule, got[7].verdict) == ("example.com", "example.com/en/7", "allow")
    assert (got[8].rule, got[8].verdict, got[8].path) == ("example.net/de/8", "block", "/de/81") and got[5].verdict == got[6].verdict == "allow" and got[5].host == ""
    assert got[2].verdict == "block" and got[4].verdict == "allow" and got[4].trust > 0 and got[9].rule == "com/en/"
    import duckdb

    c = duckdb.connect()
    c.register("pages", df.toPandas())
    sql = c.sql(linkrank.oracle())
    want = {r[sql.columns.index("page_id")]: r for r in sql.fetchall()}
    for i, r in got.items():
        assert (r.verdict, r.trust, r.distrust) == tuple(want[i][sql.columns.index(c)] for c in ("verdict", "trust", "distrust"))
    assert linkrank.judge(df.limit(0)).count() == 0


def test_mixture(spark, small):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    r = mixture.rates(docs, labels).toPandas()
    assert len(r) == docs.count() and (r.rate >= 0).all() and np.allclose(r[["p0", "p1", "p2", "p3"]].sum(axis=1), 1)
    for d, w in enumerate(mixture.WANTED):
        have, mass = (r.rate * r.tokens * r[f"p{d}"]).sum(), (r.tokens * r[f"p{d}"]).sum()
        assert abs(have - w * mass) <= max(0.02 * mass, 50)
    assert mixture.rates(docs.limit(0), labels).count() == 0 and mixture.rates(docs.limit(5), labels.limit(0)).count() == 5


def test_mixture_meets_its_targets(spark, small):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    r = mixture.rates(docs, labels).toPandas()
    off = [abs((r.rate * r.tokens * r[f"p{d}"]).sum() / (r.tokens * r[f"p{d}"]).sum() - w) for d, w in enumerate(mixture.WANTED)]
    assert max(off) < 1e-4 and r.residual.iloc[0] == pytest.approx(max(off), abs=1e-6)
    # documents that belong to all domains alike can't meet targets that differ: the least squares, and a residual that says so
    r = mixture.rates(docs.limit(5), labels.limit(0)).toPandas()
    assert np.allclose(r.rate, np.mean(mixture.WANTED), atol=1e-3) and r.residual.iloc[0] == pytest.approx(max(mixture.WANTED) - np.mean(mixture.WANTED), abs=1e-3)


def keyed(key, *parts):
    return int(hashlib.sha256("|".join([key, *map(str, parts)]).encode()).hexdigest()[:15], 16)


def test_pseudonyms_equal_a_plain_feistel_network(spark):
    def digits(d, key):
        n, h = len(d), len(d) // 2
        left, right = int(d[:h]), int(d[h:])
        for i in range(pseudonyms.ROUNDS):
            if i % 2 == 0:
                left = (left + keyed(key, n, i, right)) % 10**h
            else:
                right = (right + keyed(key, n, i, left)) % 10 ** (n - h)
        return str(left).zfill(h) + str(right).zfill(n - h)

    def card(d):
        p = digits(d[:-1], "k")
        total = sum(sum(divmod(2 * int(c), 10)) if i % 2 == 0 else int(c) for i, c in enumerate(reversed(p)))
        return p + str(-total % 10)

    def address(a):
        o = list(map(int, a.split(".")))
        left, right = o[0] * 256 + o[1], o[2] * 256 + o[3]
        for i in range(pseudonyms.ROUNDS):
            if i % 2 == 0:
                left = (left + keyed("ka", i, right)) % 65536
            else:
                right = (right + keyed("ka", i, left)) % 65536
        return f"{left // 256}.{left % 256}.{right // 256}.{right % 256}"

    rnd = random.Random(4)
    cards = []
    while len(cards) < 20:
        d = "".join(str(rnd.randrange(10)) for _ in range(rnd.choice([13, 15, 16, 19])))
        if sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0:
            cards.append(d)
    addresses = [".".join(str(rnd.randrange(256)) for _ in range(4)) for _ in range(20)]
    rows = [(i, f"x {c} y {a}") for i, (c, a) in enumerate(zip(cards, addresses))]
    got = {r.doc_id: r.text for r in pseudonyms.pseudonymise(spark.createDataFrame(rows, "doc_id long, text string"), "k").collect()}
    assert got == {i: f"x {card(c)} y {address(a)}" for i, (c, a) in enumerate(zip(cards, addresses))}
    long = "call 4111111111111111 " * 3000
    odd = spark.createDataFrame([(1, long, 5, ["z"]), (None, None, None, None)], "doc_id long, text string, n_replaced int, _found array<string>")
    out = {r.doc_id: r for r in pseudonyms.pseudonymise(odd, "k").collect()}
    assert out[1].n_replaced == 3000 and out[1]["_found"] == ["z"] and out[None].text is None and pseudonyms.pseudonymise(odd.limit(0), "k").count() == 0


def test_mixture_posteriors_equal_plain_naive_bayes(spark, small):
    import xxhash

    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    texts = {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
    domain = {}
    for r in labels.collect():
        if r.quality in (0, 1) and r.toxic in (0, 1):
            domain[r.doc_id] = min(domain.get(r.doc_id, 9), r.quality + 2 * r.toxic)
    bucket = lambda w: xxhash.xxh64(w, seed=42).intdigest() % mixture.BUCKETS
    bags = {i: [bucket(w) for w in re.split("[\\x20\\x09-\\x0D]+", t.lower()) if w] for i, t in texts.items()}
    counts, sizes = np.full((4, mixture.BUCKETS), 0.5), Counter(domain.values())
    for i, d in domain.items():
        for b in bags.get(i, ()):
            counts[d, b] += 1
    like = np.log(counts / counts.sum(axis=1, keepdims=True))
    prior = [math.log((sizes[d] + 1) / (sum(sizes.values()) + 4)) for d in range(4)]
    rows = mixture.rates(docs, labels).collect()
    for r in rows:
        score = np.array([like[d, bags[r.doc_id]].sum() / math.sqrt(max(1, len(bags[r.doc_id]))) + prior[d] for d in range(4)])
        p = np.exp(score - score.max())
        assert np.allclose([r.p0, r.p1, r.p2, r.p3], p / p.sum(), atol=1e-9) and r.tokens == len(bags[r.doc_id])
    # no other nonnegative rates of the same distance from one come nearer to the targets
    p, t, rate = np.array([[r.p0, r.p1, r.p2, r.p3] for r in rows]), np.array([r.tokens for r in rows]), np.array([r.rate for r in rows])
    mass = p.T @ t
    cost = lambda x: (((p.T @ (t * x) - np.array(mixture.WANTED) * mass) / mass) ** 2).sum() + mixture.RIDGE * (t * (x - 1) ** 2).sum() / mass.sum()
    rng = np.random.default_rng(0)
    for size in (0.3, 0.03, 0.003):
        for _ in range(50):
            assert cost(np.maximum(0, rate + size * rng.normal(size=len(rate)))) >= cost(rate) - 1e-9
    twice = spark.createDataFrame([(1, 0, 0), (1, 1, 1), (None, 1, 0), (2, None, 1)], "doc_id long, quality int, toxic int")
    assert mixture.rates(docs.limit(20), twice).count() == 20
    marked = docs.limit(20).withColumn("mix_rate", F_lit(1)).withColumn("rate", F_lit("x"))
    assert mixture.mixed(marked, labels).columns.count("mix_rate") == 1


def F_lit(x):
    from pyspark.sql import functions as F

    return F.lit(x)


def test_decontamination_equals_all_alignments(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text")
    bench = spark.read.parquet(f"{small}/benchmark.parquet")
    words = {r.doc_id: WORD.findall((r.text or "").translate(LOWER)) for r in docs.collect()}
    items = {r.item_id: WORD.findall((r.text or "").translate(LOWER)) for r in bench.collect()}
    want = {i: set() for i in words}
    for item, w in items.items():
        at = {}
        for n, x in enumerate(w):
            at.setdefault(x, []).append(n)
        for i, d in words.items():
            shifts = Counter(n - m for n, x in enumerate(d) for m in at.get(x, ()))
            for shift, n in shifts.items():
                if 5 * n >= 4 * min(13, len(w)):
                    lo, hi = max(0, shift), min(len(d), shift + len(w))
                    start, stop, _ = decontam.longest_stretch(np.array([d[k] == w[k - shift] for k in range(lo, hi)]))
                    if stop - start >= min(13, len(w)):
                        want[i].add(item)
    got = {r.doc_id: set(r["items"]) for r in decontam.decontaminate(docs, bench).collect()}
    assert all(got[i] <= want[i] for i in want)
    assert sum(map(len, got.values())) >= 0.98 * sum(map(len, want.values())) > 0


@pytest.mark.parametrize("name", ["quality", "near", "repeats", "units", "lines", "decontam", "lm", "mixture", "pseudonyms"])
def test_odd_rows(spark, name):
    """Rows without a number, repeated rows, repeated numbers, and columns named like the operators' own."""
    long = prose(7, 500)
    rows = [(None, long), (None, None), (1, long), (1, long), (1, "another text " * 9), (2, None), (3, ""), (4, long + " end")]
    names = "n_shingles kept component_id spans start n_bytes line words keys items seed node removed_lines score row rare tokens rate copies n_replaced _slot".split()
    docs = spark.createDataFrame([(i, t, *["x"] * len(names)) for i, t in rows], "doc_id long, text string, " + ", ".join(f"`{n}` string" for n in names))
    bench = spark.createDataFrame([(None, long), (1, prose(8, 40))], "item_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0), (4, 0, 0)], "doc_id long, quality int, toxic int")
    run = {
        "quality": lambda d: quality.quality(d), "near": lambda d: nearjoin.near_duplicates(d, 2), "repeats": lambda d: repeats.remove_repeats(d), "units": lambda d: unithash.remove_units(d),
        "lines": lambda d: linejoin.remove_lines(d), "decontam": lambda d: decontam.decontaminate(d, bench), "lm": lambda d: mixing_lm.score(d), "mixture": lambda d: mixture.rates(d, labels), "pseudonyms": lambda d: pseudonyms.pseudonymise(d, "k"),
    }[name]
    got = run(docs).collect()
    assert len(got) == (5 if name == "mixture" else len(rows))
    assert sum(r.doc_id is None for r in got) == (1 if name == "mixture" else 2)
    assert run(docs.limit(0)).count() == 0
    if name == "near":
        assert all(r.kept for r in got if r.doc_id is None) and not next(r for r in got if r.doc_id == 4).kept
    if name == "lm":
        assert len({(r.base_score, r.score) for r in got if r.doc_id == 1 and r.n_tokens == 501}) == 1


def test_packed_pairs_are_whole():
    import pyarrow as pa

    rnd = random.Random(5)
    batch = pa.RecordBatch.from_arrays([pa.array([" ".join(f"w{rnd.randrange(9)}" for _ in range(300)) for _ in range(20)])], names=["text"])
    plain = sorted((r["key"] % 2**64, r["next"] % 2**32, r["n"]) for b in mixing_lm.count_pairs(iter([batch])) for r in b.to_pylist())
    lots = [r for b in mixing_lm.press_lots(3)(iter([batch])) for r in b.to_pylist()]
    assert sorted(r["span"] for r in lots) == list(range(8))
    assert sorted(x for r in lots for x in zip(*(c.tolist() for c in mixing_lm.unpress_pairs(r["packed"])))) == plain
    assert all(k >> 61 == r["span"] for r in lots for k in mixing_lm.unpress_pairs(r["packed"])[0].tolist())
    # lots of one span are added up before the best follower is chosen
    twice = pa.RecordBatch.from_pylist([{"packed": r["packed"]} for r in lots if r["span"] == 2] * 2)
    once = pa.RecordBatch.from_pylist([{"packed": r["packed"]} for r in lots if r["span"] == 2])
    a, b = (next(iter(mixing_lm.span_followers(14)((2,), iter([x])))).to_pylist()[0] for x in (twice, once))
    assert a["n"] == b["n"] > 0


def test_every_training_text_fits_the_gates(spark, monkeypatch):
    seen, plain = [], mixing_lm.fitted_weights
    monkeypatch.setattr(mixing_lm, "fitted_weights", lambda training, *more: seen.append(training.count()) or plain(training, *more))
    texts = spark.range(9000).selectExpr("id as doc_id", "concat('a b c ', id % 50) as text")
    n = texts.filter("crc32(cast(doc_id as string)) % 5 <> 1").count()
    monkeypatch.setattr(mixing_lm, "MAX_FIT", 4096, raising=False)
    mixing_lm.score(texts).limit(1).collect()
    assert seen == [n]
