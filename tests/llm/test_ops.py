"""Each operator against brute force, round trips or planted cases, with odd inputs."""

import collections
import hashlib
import itertools
import json
import math
import random
import re
import struct
import tracemalloc
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from rootweave.llm import op1_separators as op1
from rootweave.llm import op2_secrets as op2
from rootweave.llm import op3_sharding as op3
from rootweave.llm import op4_toxicity as op4
from rootweave.llm import op5_bpe as op5
from rootweave.llm import op6_topk as op6
from rootweave.llm import op7_substrings as op7
from rootweave.llm import op8_decontamination as op8
from rootweave.llm import op9_language as op9
from rootweave.llm import op10_jaccard as op10
from rootweave.llm import queries, textblocks

DOCS = "doc_id long, text string, lang string, source string, n_chars long, bucket string, key string"
LONG = "longword" * 3000
ODD = [(1, None), (2, ""), (3, " \t\n\r "), (4, LONG), (5, "wörd 日本 😀 don't 12'3 <|endoftext|>  x"), (6, "same text here"), (7, "same text here"), (7, "same text here"), (None, "no id at all"), (9, "word " * 4000)]


def docs(spark, rows):
    return spark.createDataFrame([(i, t, None, None, None, "clash", "clash") for i, t in rows], DOCS)


def collect(df, *cols):
    return sorted((tuple(r) for r in df.select(*cols).collect()), key=repr)


# ---- 5 and 1 ----


@pytest.fixture(scope="module")
def bpe():
    return op5.merges(op5.vocabulary_path()), Tokenizer.from_file(op5.vocabulary_path())


def test_encoding_equals_the_library(bpe):
    ours, theirs = bpe
    rng = random.Random(3)
    parts = ["a", "b", " ", "  ", "\n", "é", "23", "'s", "'t", "<|endoftext|>", "日本", " ", "!", "...", "x" * 50, "The", " th", "\x1c", "　", "😀", "ab" * 100, "\r\n"]
    for _ in range(400):
        s = "".join(rng.choice(parts) for _ in range(rng.randint(0, 25)))
        ids = ours.encode(s)
        assert ids == theirs.encode(s, add_special_tokens=False).ids
        assert "".join(ours.decode(ids, 5)) == s == theirs.decode(ids, skip_special_tokens=False)


def test_a_stream_in_blocks_gives_the_same_tokens(bpe):
    ours, theirs = bpe
    rng = random.Random(4)
    for size in (3, 97, 4096):
        s = "".join(rng.choice("abcdefgthionersAB") for _ in range(1500)).encode()
        assert list(ours.stream(s[i : i + size] for i in range(0, len(s), size))) == theirs.encode(s.decode(), add_special_tokens=False).ids


def test_texts_without_a_cut_take_a_window_only(bpe, monkeypatch):
    ours, theirs = bpe
    monkeypatch.setattr(op5, "BLOCK", 64)
    rng = random.Random(5)
    texts = ["".join(rng.choice("abcdefé日 '\n1") for _ in range(n)) for n in (63, 64, 65, 700)]
    texts += ["x" * 4000, "ab12" * 900 + " tail word", "word " * 500, " " * 900 + "z", "é" * 1000]
    for s in texts:
        parts = list(ours.blocks(s))
        assert list(itertools.chain.from_iterable(parts)) == theirs.encode(s, add_special_tokens=False).ids
        assert max(map(len, parts)) <= 400
    held = []
    word = "".join(rng.choice("abcdefghtionersAB") for _ in range(200_000)).encode()
    tracemalloc.start()
    for i, _ in enumerate(ours.stream(word[k : k + 4096] for k in range(0, len(word), 4096))):
        if i % 5000 == 0:
            held.append(tracemalloc.get_traced_memory()[0])
    tracemalloc.stop()
    assert max(held) < held[0] + (8 << 20)


def test_other_vocabularies_are_refused():
    good = {"model": {"type": "BPE"}, "pre_tokenizer": {"type": "ByteLevel", "add_prefix_space": False}}
    op5.check_format(good)
    for bad in ({"normalizer": {"type": "NFC"}}, {"pre_tokenizer": {"type": "Whitespace"}}, {"model": {"type": "Unigram"}}):
        with pytest.raises(ValueError):
            op5.check_format(good | bad)


def test_op5_rows(spark, bpe):
    got = {(r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in op5.encode(docs(spark, ODD)).collect()}
    want = set()
    for i, t in ODD:
        ids = bpe[1].encode(t or "", add_special_tokens=False).ids
        want.add((i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == want
    assert op5.encode(docs(spark, [])).count() == 0


def test_op5_takes_pieces_and_empties_its_caches(bpe):
    texts = [f"word{i} again and again " * 600 for i in range(300)] + [None, ""]
    batch = pa.record_batch([pa.array(range(len(texts))), pa.array(texts)], ["doc_id", "text"])
    out = list(op5.encode_rows(op5.vocabulary_path(), True, op5.CACHE)(iter([batch])))
    assert len(out) > 1 and all(sum(len(texts[i] or "") for i in x["doc_id"].to_pylist()) <= op5.PIECE for x in out)
    got = pa.Table.from_batches(out)
    assert got["doc_id"].to_pylist() == list(range(len(texts)))
    for i in (0, 150, 299, 300, 301):
        assert got["token_ids"][i].as_py() == bpe[1].encode(texts[i] or "", add_special_tokens=False).ids
    held = op5.merges(op5.vocabulary_path(), op5.CACHE)
    assert not any((held.cache, held.older, held.small, held.fits))


def test_op1_counts_across_blocks(spark, bpe):
    rows = [(i, t) for i, t in ODD if i is not None]
    want = sorted(((i, len(bpe[1].encode((t or "").replace("<|endoftext|>", ""), add_special_tokens=False).ids)) for i, t in rows), key=repr)
    plain = docs(spark, [(i, t and t.replace("<|endoftext|>", "")) for i, t in rows]).repartition(3)
    for block in (1 << 16, 7):
        assert collect(op1.count(plain, block=block), "doc_id", "n_tokens") == want
    assert op1.count(docs(spark, [])).count() == 0


def test_op1_texts_that_spell_the_separator(spark):
    spec = json.loads(open(op5.vocabulary_path(), encoding="utf-8").read())
    plain = Tokenizer.from_str(json.dumps(spec | {"added_tokens": []}))
    rows = [(1, "a<|endoftext|>b"), (2, "c d"), (3, "e"), (4, "<|endoftext|>" * 3), (5, None), (6, "f g h<|endoftext|>")]
    want = [(i, len(plain.encode(t or "", add_special_tokens=False).ids)) for i, t in rows]
    for block in (1 << 16, 7):
        assert collect(op1.count(docs(spark, rows).coalesce(1), block=block), "doc_id", "n_tokens") == want


def test_op1_scans_any_blocks(spark):
    rng, end = random.Random(8), 9
    files, want = [], []
    for f in range(3):
        tokens = [rng.choice([1, 2, 3, 4, end]) for _ in range(200)] + ([] if f else [end])
        text = "".join("|" if t == end else "x" for t in tokens)
        lengths = [len(x) for x in text.split("|")]
        lengths = lengths if lengths[-1] else lengths[:-1]
        want += [(f, i, n) for i, n in enumerate(lengths)]
        cuts = sorted(rng.sample(range(1, 200), 17))
        for b, (i, j) in enumerate(itertools.pairwise([0, *cuts, len(tokens)])):
            files.append((f, b, np.array(tokens[i:j], np.uint16).tobytes()))
    df = spark.createDataFrame([(f, b, bytearray(t)) for f, b, t in files], "file long, block long, tokens binary")
    for group in (1, 4, 1024):
        assert collect(op1.scan(df, end, 2, group), "file", "ordinal", "n_tokens") == sorted(want, key=repr)


# ---- 2 ----


def test_op2_keeps_secrets_and_drops_the_rest(spark):
    forest = op2.fit(op2.labelled_findings(spark))
    rows = [
        (1, 'the token = "0123456789abcdef0123456789abcdef01234567" ends'),
        (2, "see commit 4f3a1c9e8b7d6f5a4c3b2a190817263544536271 for it"),
        (3, "path /usr/lib/x86_64-linux-gnu/libc.so.6 and mail a.9@mail2.example.com"),
        (4, 'password = "Xk29vQpL77aZ"'),
        *[(10 + (i or 0), t) for i, t in ODD],
    ]
    got = op2.scan(docs(spark, rows), forest).collect()
    assert {r.doc_id for r in got if r.is_secret} == {1, 4}
    found = next(r for r in got if r.doc_id == 1)
    assert rows[0][1][found.start :].startswith(found.value)
    clean = {r.doc_id: r.text for r in op2.redact(docs(spark, rows), forest).collect()}
    assert clean[1] == f'the token = "{op2.MASK}" ends' and clean[2] == rows[1][1] and clean[11] is None
    plan = op2.scan(docs(spark, rows), forest)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_op2_judges_every_place(spark):
    forest = op2.fit(op2.labelled_findings(spark))
    value = "4f3a1c9e8b7d6f5a4c3b2a190817263544536271"
    text = f'日本 😀 see commit {value} for it. ' + "filler words here " * 5 + f'the token = "{value}" ends, password = "Xk29vQpL77aZ" and ./a/{value}x1.so'
    many = " ".join(f"w {value[:20]}{i:05d}" for i in range(700))
    got = op2.scan(docs(spark, [(1, text), (2, many)]), forest).collect()
    assert all(({1: text, 2: many}[r.doc_id])[r.start :].startswith(r.value) for r in got)
    assert sorted(r.start for r in got if r.value == value) == [text.index(value), text.index(f'"{value}') + 1]
    assert [r.is_secret for r in sorted(got, key=lambda r: r.start) if r.value == value] == [False, True]
    assert len({r.start for r in got if r.doc_id == 2}) == 700
    clean = {r.doc_id: r.text for r in op2.redact(docs(spark, [(1, text)]), forest).collect()}
    assert value not in clean[1]


def test_op2_takes_long_assigned_values_whole(spark):
    value = "Xk29!vQ$pL77" * 40
    got = op2.scan(docs(spark, [(1, f'password = "{value}" end')]), op2.Forest(np.zeros((0, len(op2.NAMES))), np.zeros(0))).collect()
    assert [(r.start, r.value) for r in got] == [(12, value)]
    clean = op2.redact(docs(spark, [(1, f'password = "{value}" end')]), op2.Forest(np.zeros((0, len(op2.NAMES))), np.zeros(0))).first().text
    assert clean == f'password = "{op2.MASK}" end'


def test_op2_finds_the_secrets_of_the_documents_alone(spark):
    """Runs of 32 and more hex digits are all secrets in these documents; numbers, addresses and mail names aren't."""
    rows = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    got = op2.scan(rows, op2.fit(op2.labelled_findings(spark))).collect()
    pattern = re.compile(r"(?<![0-9A-Fa-f])[0-9A-Fa-f]{32,}(?![0-9A-Fa-f])")
    want = {(r.doc_id, m.start(), m.group()) for r in rows.collect() for m in pattern.finditer(r.text or "")}
    assert want and {(r.doc_id, r.start, r.value) for r in got if r.is_secret} == want
    assert any(not r.is_secret for r in got)


# ---- 3 ----


def test_op3_law_slots_and_growth(spark):
    got = op3.assign(docs(spark, ODD + [(i, f"t{i}") for i in range(100, 1100)]), 8).collect()
    rows = ODD + [(i, f"t{i}") for i in range(100, 1100)]
    assert sorted((r.doc_id, r.size, r.text_crc32) for r in got if r.doc_id is not None) == sorted((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in rows if i is not None)
    per = collections.defaultdict(list)
    for r in got:
        per[r.shard].append(r.slot)
        assert r.grown_shard in (r.shard, 8)
    assert set(per) == set(range(8))
    for slots in per.values():
        assert sorted(slots) == list(range(len(slots)))

    def mix(seed, data):
        return xxhash.xxh64_intdigest(data, seed)

    def draw(i, s):  # the engine's hash of a long, then of an int, each seeding the next
        return mix(mix(42, struct.pack("<q", i)), struct.pack("<i", s)) >> 11

    for r in got[:50]:
        if r.doc_id is not None:
            assert r.shard == max(range(8), key=lambda s: (draw(r.doc_id, s), -s))


def test_op3_weights(spark):
    got = collections.Counter(r.shard for r in op3.assign(docs(spark, [(i, "") for i in range(4000)]), [1.0, 3.0]).collect())
    assert 0.7 < got[1] / 4000 < 0.8


# ---- 4 and 9 ----


def test_op4_learns_from_bags_and_locates(spark):
    rng = random.Random(5)
    calm = [f"w{i}" for i in range(60)]
    rows, labels = [], []
    for i in range(300):
        sentences = [" ".join(rng.choices(calm, k=8)) for _ in range(6)]
        toxic = i % 3 == 0
        if toxic:
            sentences[rng.randrange(6)] += " vile"
        rows.append((i, ". ".join(sentences)))
        labels.append((i, 1, int(toxic)))
    labelled = spark.createDataFrame([*labels, (5, None, None)], "doc_id long, quality int, toxic int")
    model = op4.fit(docs(spark, rows), labelled)
    got = {r.doc_id: r for r in op4.score(docs(spark, rows + ODD[:3]), model).collect() if r.doc_id is not None}
    assert all((got[i].score >= 0.3) == (i % 3 == 0) for i, _ in rows[4:])
    spot = got[3 * 20].offending
    assert len(spot) == 1 and "vile" in rows[60][1][spot[0]["start"] : spot[0]["end"]]
    empty = op4.fit(docs(spark, []), labelled.limit(0))
    assert {r.score for r in op4.score(docs(spark, ODD), empty).collect()} == {0.0}


def test_op9_families_then_languages(spark, sf):
    rows = spark.read.parquet(f"{sf}/documents.parquet")
    got = op9.predict(rows, op9.fit(rows), keep=("doc_id", "lang", "text"))
    out = got.filter(op9.held_out(F.col("doc_id"))).collect()
    assert sum(r.lang == r.lang_pred for r in out) >= 0.95 * len(out)
    odd = {r.doc_id: (r.lang_pred, r.score) for r in op9.predict(docs(spark, [*ODD[:3], (8, "12 34 !!"), (10, "½ ² Ⅷ _")]), op9.fit(rows)).collect()}
    assert set(odd.values()) == {("und", 0.0)}
    assert {r.lang_pred for r in op9.predict(docs(spark, ODD), None).collect()} == {"und"}


# ---- 6, 7, 10: brute force ----


def test_op6_skips_blocks_that_cannot_hold_a_best(monkeypatch):
    monkeypatch.setattr(op6, "BLOCK", 8)
    rng = np.random.default_rng(2)
    data = rng.integers(-5, 6, (400, 6)) + np.repeat(rng.integers(-100, 101, (50, 6)), 8, axis=0)
    blocks = op6.Blocks(np.arange(400), op6.narrow(data))
    for q in (0, 13, 399):
        scores = data @ data[q]
        want = sorted(((-int(s), i) for i, s in enumerate(scores) if i != q))[:5]
        ids, got = next(blocks.best(np.array([q]), data[q : q + 1], 5))
        assert sorted((-int(s), int(i)) for i, s in zip(ids, got, strict=True)) == want
    assert blocks.visited < 3 * 50 / 3  # a third of all at most
    assert op6.narrow(np.array([[-128, 127]])).dtype == np.int8 and op6.narrow(np.array([[1 << 40]])).dtype == np.int64


def test_op6_against_brute_force(spark):
    rng = np.random.default_rng(2)
    rows = [(i, rng.normal(size=8).round(2).tolist(), i) for i in range(300)]
    rows += [(300, None, 0), (301, [1.0, None] + [0.0] * 6, 0), (302, [float("nan")] * 8, 0), (303, [], 0), (40, rows[7][1], 1), (400, rows[20][1], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank int")
    got = collect(op6.top_k(df, df.filter("vec_id % 20 = 0").dropDuplicates(["vec_id"]), 5), "query_id", "rank", "vec_id", "score")
    known = [(i, np.floor(np.float32(v).astype(float) * 64).astype(int)) for i, v, _ in rows[:300] + rows[304:]]
    queries_ = {}
    for i, v in known:
        if i % 20 == 0 and i != 40:
            queries_.setdefault(i, v)
    want = []
    for q, v in queries_.items():
        best = sorted(((-int(v @ x), i) for i, x in known if i != q))[:5]
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(best)]
    assert sorted(r for r in got if r[0] != 40) == sorted(want)
    assert op6.top_k(df.limit(0), df.limit(0), 5).count() == 0


def brute_windows(rows, width):
    seen, out = {}, {}
    places = []
    for i, t in rows:
        w = (t or "").encode().split()
        places += [(i if i is not None else -(1 << 63), p, tuple(w[p : p + width])) for p in range(len(w) - width + 1)]
    for i, p, s in sorted(places):
        seen.setdefault(s, (i, p))
    for i, t in rows:
        w = (t or "").encode().split()
        k = i if i is not None else -(1 << 63)
        gone = {p + j for p in range(len(w) - width + 1) if seen[tuple(w[p : p + width])] < (k, p) for j in range(width)}
        kept = b" ".join(x for j, x in enumerate(w) if j not in gone)
        out.setdefault(i, []).append((len(w), len(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(((i, *x) for i, xs in out.items() for x in xs), key=repr)


@pytest.mark.parametrize("width", [20, 6])
def test_op7_against_brute_force(spark, monkeypatch, width):
    if width == 6:  # every minimiser is hot
        monkeypatch.setattr(op7, "HOT", 0)
        monkeypatch.setattr(op7, "buckets", lambda *a: 5000)
        monkeypatch.setattr(op7, "MOST_PARTITIONS", 4)
    rng = random.Random(6)
    passage = [f"p{i}" for i in range(30)]
    rows = list(ODD)
    for i in range(20, 60):
        w = [f"w{rng.randrange(9)}" for _ in range(rng.randrange(60))]
        if i % 3 == 0:
            at = rng.randrange(len(w) + 1)
            w[at:at] = passage[rng.randrange(5) :]
        rows.append((i, " \n".join(w)))
    rows += [(70, "a " * 50), (70, "b a " * 30), (71, rows[-1][1])]
    rng.shuffle(rows)
    got = collect(op7.dedup(docs(spark, rows).repartition(3), width=width, mer=min(5, width)), "doc_id", "n_words", "n_removed", "kept_sha256")
    assert got == brute_windows(rows, width)
    assert op7.dedup(docs(spark, [])).count() == 0


def brute_groups(rows, width=5, threshold=75):
    sets = []
    for _, t in rows:
        w = [bytes(c + 32 if 65 <= c <= 90 else c for c in x) for x in (t or "").encode().split()]
        sets.append({tuple(w[p : p + width]) for p in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    lab = list(range(len(rows)))

    def root(x):
        while lab[x] != x:
            x = lab[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= threshold * (len(sets[i]) + len(sets[j]) - both):
                lab[max(root(i), root(j))] = min(root(i), root(j))
    least = collections.defaultdict(list)
    for i, (k, _) in enumerate(rows):
        if k is not None:
            least[root(i)].append(k)
    return sorted(((k, len(sets[i]), (min(least[root(i)]) if least[root(i)] else None) if sets[i] else k) for i, (k, _) in enumerate(rows)), key=repr)


@pytest.mark.parametrize(("threshold", "options"), [(75, {}), (60, {"split": 2}), (75, {"spread": 0})])
def test_op10_against_brute_force(spark, monkeypatch, threshold, options):
    """Also with symbols cut into blocks of two sets, and with sketches of so few parts that no set has enough symbols."""
    monkeypatch.setattr(op10, "PAIRS", 1 if options else 16)
    monkeypatch.setattr(textblocks, "MOST_SENT", 0 if options else 1 << 20)
    rng = random.Random(7)
    rows = [*ODD, *[(None, f"nobody {i % 3} has an id for these seven words") for i in range(9)]]
    for base in range(6):
        words = [f"v{rng.randrange(400)}" for _ in range(rng.choice([6, 12, 40, 150, 300]))]
        for k in range(8):
            w = list(words)
            for _ in range(rng.randrange(1 + len(w) // 25)):
                w[rng.randrange(len(w))] = f"e{rng.randrange(50)}"
            if k == 3:
                w = w[: len(w) * 4 // 5]
            rows.append((100 * (base + 1) + k, " ".join(w).upper() if k % 2 else " ".join(w)))
    rng.shuffle(rows)
    got = collect(op10.groups(docs(spark, rows).repartition(3), threshold=threshold, **options), "doc_id", "n_shingles", "component_id")
    assert got == brute_groups(rows, threshold=threshold)


@pytest.mark.parametrize("home", [1 << 10, 2 << 20])
def test_op10_sends_a_sketch_once_a_home(spark, monkeypatch, home):
    """Sets that share hundreds of symbols, and few of them enough tokens: right groups, and no sketch for each symbol."""
    monkeypatch.setattr(op10, "HOME", home)
    monkeypatch.setattr(op10, "HELD", 1 << 14)
    rng = random.Random(3)
    shared = [f"w{i}" for i in range(300)]
    rows = [(i, " ".join([*shared[: rng.choice([200, 280])], *(f"x{i}_{k}" for k in range(rng.choice([8, 40, 90])))])) for i in range(60)]
    sent = []
    kept = op10.Join.housed
    monkeypatch.setattr(op10.Join, "housed", lambda self, asked: sent.append(kept(self, asked)) or sent[-1])
    got = collect(op10.groups(docs(spark, rows).repartition(3)), "doc_id", "n_shingles", "component_id")
    assert got == brute_groups(rows)
    assert sent
    for asked, _ in sent:
        homes, entries = asked.select("set", "home").distinct().count(), asked.count()
        assert homes <= entries // 10 if home > 1 << 20 else homes == entries


def test_op10_counts_shared_tokens_in_little_memory():
    """At most 40 bytes for each token of a bucket at once, and right counts."""
    rng, blobs, sets_of = np.random.default_rng(1), [], {}
    for c in range(40):
        own, count = np.arange(c * 500, c * 500 + 500), rng.integers(1, 20, 500).astype(np.uint32)
        token = rng.integers(0, 1 << 18, int(count.sum())).astype(np.uint32)
        blobs.append(op10.pack(own, count, token))
        for s, t in zip(np.repeat(own, count).tolist(), token.tolist(), strict=True):
            sets_of.setdefault(t, []).append(s)
    n = sum(map(len, sets_of.values()))
    want = {}
    for found in sets_of.values():
        for s in found if len(found) > 1 else ():
            want[s] = want.get(s, 0) + 1
    table_ = pa.table({"packed": pa.array(blobs, pa.binary()), "rows": pa.array([b""] * 40, pa.binary())})
    tracemalloc.start()
    got = op10.share(table_)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert dict(zip(got.column("set").to_pylist(), got.column("n").to_pylist(), strict=True)) == want
    assert peak < 40 * n


def test_op10_empty(spark):
    assert op10.groups(docs(spark, [])).count() == 0


# ---- 8 ----


def test_op8_templates_and_slots(spark):
    question = "Anna has 12 apples and Bob has 12 pears so how many fruits does Anna own after 3 days of work"
    bench = spark.createDataFrame([(1, question), (2, "one two three four"), (3, None), (4, "")], "item_id long, text string")
    rows = [
        (21, f"Well then. {question}, he said"),
        (22, "Well then. Carl has 47 apples and Dora has 47 pears so how many fruits does Carl own after 9 days of work, he said"),
        (23, "Well then. Carl has 47 apples and Dora has 48 pears so how many fruits does Emil own after 9 days of work, he said"),
        (24, "so how many days of work has he had after all that and nothing more to say here today my friend of old times"),
        (25, "x one two three four y"),
        *ODD,
    ]
    got = {(r.doc_id, r.item_id) for r in op8.leaks(docs(spark, rows), bench).collect()}
    assert {p for p in got if p[1] == 1} == {(21, 1), (22, 1)}
    assert op8.leaks(docs(spark, rows), bench.limit(0)).count() == 0
    plan = op8.leaks(docs(spark, rows), bench)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan


def test_op8_finds_every_whole_item(spark, sf):
    con = duckdb.connect()
    want = set(con.execute(f"SELECT doc_id, item_id FROM read_parquet('{sf}/documents.parquet') d JOIN read_parquet('{sf}/benchmark.parquet') b ON contains(d.text, b.text)").fetchall())
    got = {(r.doc_id, r.item_id) for r in op8.leaks(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
    assert want <= got and len(got) <= len(want) + 2


def test_op8_finds_what_the_rule_accepts_at_any_offset(spark):
    words = [f"w{chr(97 + i)}x" for i in range(20)]
    named = "The river Is near a hill and Then it bends so that The boats turn back to port again"
    bench = spark.createDataFrame([(1, " ".join(words)), (2, named)], "item_id long, text string")
    thin = [w if i % 5 in (0, 1, 3) else f"q{chr(97 + i)}" for i, w in enumerate(words)]  # 12 of 20, never 3 in a row
    few = [w if i % 2 == 0 else f"q{chr(97 + i)}" for i, w in enumerate(words)]  # 10 of 20
    rows = []
    for k in range(9):
        before = " ".join(["pad"] * k)
        rows += [(10 + k, f"{before} {' '.join(thin)} end"), (30 + k, f"{before} {named.upper()} end"), (50 + k, f"{before} {' '.join(few)} end")]
    got = {(r.doc_id, r.item_id, r.n_agree) for r in op8.leaks(docs(spark, rows), bench).collect()}
    assert got == {(10 + k, 1, 12) for k in range(9)} | {(30 + k, 2, 19) for k in range(9)}


def op8_by_hand(texts, items):
    """(doc, item) -> n_agree of the best consistent place, over every shift of every item; plain words, names and numbers only."""

    def template(text):
        return [("#", w) if w.isdigit() else ("N", w.lower()) if w[0].isupper() and w[1:].islower() else ("", w.lower()) for w in text.split()]

    out = {}
    for (d, text), (i, item) in itertools.product(texts, items):
        a, b = template(item), template(text)
        need = max(math.ceil(len(a) * op8.SHARE), min(op8.LEAST, len(a)))
        for shift in range(1 - len(a), len(b)):
            z = [(x, b[k + shift]) for k, x in enumerate(a) if 0 <= k + shift < len(b)]
            z = [(x, y) for x, y in z if (x[0] == y[0] != "") or (x[1] == y[1] and "#" not in (x[0], y[0]))]
            slots = {(x, y) for x, y in z if x[0] == y[0] != ""}
            if len(z) >= need and len({x for x, _ in slots}) == len(slots):
                out[d, i] = max(out.get((d, i), 0), len(z))
    return out


def test_op8_against_every_shift_of_every_item(spark):
    rng = random.Random(8)
    words = ["the", "of", "boat", "hill", "Ann", "Bob", "Cid", "river", "owns", "12", "7", "305", "why", "long"]
    items = [(i, " ".join(rng.choice(words) for _ in range(rng.randint(3, 9)))) for i in range(12)]
    texts = []
    for d in range(150):
        own = rng.choice(items)[1].split()
        own = [rng.choice(words) if rng.random() < 0.25 else w for w in own]
        texts.append((d, " ".join([rng.choice(words) for _ in range(rng.randint(0, 6))] + own + [rng.choice(words) for _ in range(rng.randint(0, 6))])))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r.doc_id, r.item_id): r.n_agree for r in op8.leaks(docs(spark, texts), bench).collect()}
    want = op8_by_hand(texts, items)
    assert len(want) > 100 and got == want


# ---- SQL and the pipeline ----


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_queries_against_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    df = queries.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    want = con.sql(queries.ORACLES[name])
    assert collect(df, *cols) == sorted(map(tuple, want.select(*cols).fetchall()), key=repr)


def test_pipeline_keeps_clean_documents_once(spark, sf):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, sf)
    ids = [r.doc_id for r in out.select("doc_id").collect()]
    assert len(ids) == len(set(ids))
    rows = spark.read.parquet(f"{sf}/documents.parquet")
    leaky = {r.doc_id for r in op8.leaks(rows, spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
    keep = {r.doc_id for r in op10.groups(rows).filter("doc_id = component_id").collect()}
    assert set(ids) == keep - leaky
    assert {"n_tokens", "token_ids"} <= set(out.columns)
    assert json.dumps([k for k, _ in corpus_pipeline.STAGES])


def test_pipeline_keeps_rows_with_null_or_repeated_ids(spark, sf):
    import corpus_pipeline

    item = spark.read.parquet(f"{sf}/benchmark.parquet").first().text
    text = lambda k: " ".join(f"{w}{k}" for w in "alpha beta gamma delta eps zeta eta theta iota kappa".split())
    rows = [(None, text("a")), (None, text("b")), (5, text("c")), (5, text("d")), (8, text("e")), (7, text("e")), (None, text("e")), (None, text("f")), (None, text("f"))]
    got = corpus_pipeline.near_duplicates(spark, docs(spark, rows).repartition(3), sf)
    assert collect(got, "doc_id", "text") == sorted([*rows[:4], (7, text("e")), (None, text("f"))], key=repr)
    leaky = [(None, f"so {item} end"), (6, f"so {item} end"), (6, text("g"))]
    got = corpus_pipeline.decontaminate(spark, docs(spark, rows + leaky), sf)
    assert collect(got, "doc_id", "text") == sorted([*rows, leaky[2]], key=repr)
    found = op8.leaks(docs(spark, leaky), spark.read.parquet(f"{sf}/benchmark.parquet")).collect()
    assert {r.doc_id for r in found} == {None, 6}
