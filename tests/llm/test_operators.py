"""The training-data operators against brute force, on small fixtures with awkward rows."""

import hashlib
import itertools
import re
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from conftest import SF, same_rows
from structmine.llm import chunks, common, exact_dedup, language_id, line_dedup, lm_score, packing, quality, registry, repeated_spans, simhash, source_mixing, vector_search

WORDS = "the of and thing order river stone light under never again water"
LONG = " ".join(f"{a}{b}" for a, b in itertools.product(WORDS.split(), WORDS.split()))
DOCS = [
    (1, LONG, "en", "a"),
    (2, LONG, "en", "a"),
    (3, "x" + LONG[5:600], "en", "b"),
    (4, None, None, None),
    (5, "", "en", "a"),
    (6, "   \n\t ", "en", "b"),
    (7, "Short text", "en", None),
    (8, "Short  \n text", "en", "a"),
    (9, "é" * 500, "fr", "c"),
    (9, "é" * 500, "fr", "c"),
    (10, "one line of words that is long enough\nand another line that goes on\nend", "en", "a"),
    (11, "front\none line of words that is long enough\nand another line that goes on\nother end", "en", "a"),
    (None, "Short text", "en", "a"),
    (12, LONG.replace("river", "RIVER"), "en", "a"),
]


@pytest.fixture(scope="session")
def docs(spark):
    rows = spark.createDataFrame(DOCS, "doc_id long, text string, lang string, source string")
    # Extra columns whose names the operators use inside.
    return rows.withColumns({"id": F.lit("clash"), "size": F.lit(1.5), "_key": F.lit(None).cast("string"), "key": F.lit("k"), "n": F.lit(0)}).repartition(3)


@pytest.fixture(scope="session")
def empty(docs):
    return docs.filter("doc_id < 0")


def test_exact_dedup(docs, empty):
    got = exact_dedup.exact_dedup(docs).collect()
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]+", " ", t or "")
    groups = {}
    for i, t, *_ in DOCS:
        groups.setdefault(norm(t), []).append(i)
    assert len(got) == len(DOCS)
    for r in got:
        own = next(ids for t, ids in groups.items() if hashlib.sha256(t.encode()).hexdigest() == r.text_sha256)
        assert r.group_size == len(own) and r.keep_id == min(x for x in own if x is not None)
    assert sum(r.kept for r in got) == len(groups)
    assert exact_dedup.exact_dedup(empty).count() == 0


def test_sql_oracles(spark, duck):
    for key in ("op1_lm_score", "op3_line_dedup", "op8_exact_dedup", "op10_source_mixing"):
        same_rows(registry.QUERIES[key](spark, SF), duck, registry.ORACLES[key])


def test_line_dedup(docs, empty):
    got = {r.doc_id: r.text for r in line_dedup.drop_repeated_lines(docs.filter("doc_id > 9"), min_words=8).collect()}
    assert got[11] == "front\nother end" and got[10].startswith("one line") and len(got) == 3
    same = docs.sparkSession.createDataFrame([(None, LONG)] * 3 + [(7, LONG), (7, LONG), (8, "few words")] + [(8, "few words")], "doc_id long, text string")
    left = sorted(line_dedup.drop_repeated_lines(same.repartition(3)).collect(), key=repr)
    assert left == sorted([(7, LONG), (7, ""), (None, ""), (None, ""), (None, ""), (8, "few words"), (8, "few words")], key=repr)
    alone = line_dedup.drop_repeated_lines(same.filter("doc_id IS NULL").repartition(2)).collect()
    assert sorted(r.text for r in alone) == ["", "", LONG]
    all_rows = line_dedup.drop_repeated_lines(docs, min_words=8)
    assert all_rows.count() == len(DOCS) and all_rows.columns == docs.columns
    assert line_dedup.drop_repeated_lines(empty).count() == 0


@pytest.mark.parametrize("order,length", [(2, 12), (3, 20), (5, 40)])
def test_repeated_spans(docs, empty, order, length):
    passage = length - 5 if length > 30 else length
    got = repeated_spans.remove_repeats(docs, length, passage, order, with_text=True).collect()
    raw = [(i, (t or "").encode()) for i, t, *_ in DOCS]
    want = _brute_spans(raw, length, passage)
    assert sorted(map(repr, want)) == sorted(repr((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept), r.n_shared)) for r in got)
    assert repeated_spans.remove_repeats(empty).count() == 0


def _brute_spans(raw, length, passage):
    def covered(b, size, seen):
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - size + 1):
            if seen[hash(b[k : k + size])] > 1:
                gone[k : k + size] = True
        return gone

    seen = [Counter(hash(b[k : k + size]) for _, b in raw for k in range(len(b) - size + 1)) for size in (length, passage)]
    want = []
    for i, b in raw:
        gone, shared = covered(b, length, seen[0]), covered(b, passage, seen[1])
        edges = int((np.diff(np.concatenate([[False], gone]).astype(int)) == 1).sum())
        want.append((i, len(b), int(gone.sum()), edges, bytes(np.frombuffer(b, np.uint8)[~gone]), int(shared.sum())))
    return want


def test_repeated_spans_at_production_lengths(spark, monkeypatch):
    """400 bytes, several chunks, and texts that are worked on in parts."""
    rng = np.random.default_rng(7)
    words = lambda n: " ".join(f"{x:x}" for x in rng.integers(0, 1 << 20, n))
    shared = [words(n) for n in (42, 60, 70, 90, 400)]
    texts = [" ".join(shared[int(j)] if j < 5 else words(40) for j in rng.integers(0, 12, 5)) for _ in range(60)]
    texts += [words(25_000) + shared[4] + words(25_000) + shared[4][100:900] + shared[3], texts[3], "a" * 900, None]
    assert max(len(t or "") for t in texts) > chunks.pieces.__defaults__[0]
    monkeypatch.setattr(chunks.chunked, "__defaults__", (20_000,))
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    got = repeated_spans.remove_repeats(rows, with_text=True).collect()
    want = _brute_spans([(i, (t or "").encode()) for i, t in enumerate(texts)], repeated_spans.LENGTH, repeated_spans.PASSAGE)
    assert sorted(map(repr, want)) == sorted(repr((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept), r.n_shared)) for r in got)
    assert sum(w[2] > 0 for w in want) < sum(w[5] > 0 for w in want) < len(want)


def test_repeated_spans_in_parts(monkeypatch):
    """Texts in parts of many sizes, each step by itself, against brute force."""
    rng = np.random.default_rng(0)
    for trial in range(12):
        pool = [bytes(rng.integers(97, 99 + trial % 5, int(rng.integers(5, 90))).astype(np.uint8)) for _ in range(4)]
        texts = [b"".join(pool[j] for j in rng.integers(0, 4, int(rng.integers(0, 6)))) for _ in range(8)]
        texts[3] = b"".join(pool[j] for j in rng.integers(0, 4, 12)) + bytes(rng.integers(97, 123, 50).astype(np.uint8))
        for length, passage, order in ((20, 14, 3), (12, 8, 2), (45, 33, 5)):
            spans, limit = repeated_spans._Spans(length, passage, order), int(rng.integers(20, 120))
            monkeypatch.setattr(spans, "pieces", lambda row, s=spans, n=limit: chunks.pieces(*chunks.contents(row), limit=n, overlap=s.length + s.period, step=s.period))
            row = {"body": chunks._squeeze(b"".join(texts)), "ends": np.cumsum([0, *map(len, texts)]).astype("<i8").tobytes()}
            for name, keys in (("ranks", spans.sample_keys), ("passages", spans.passage_keys), ("spans", spans.span_keys)):
                row[name] = [{"counts": chunks.pack_counts(np.unique(keys(row), return_counts=True)[1])}]
            got = {}
            for first, _, offsets, gone, shared in spans.removed(row):
                for k, (a, b) in enumerate(itertools.pairwise(offsets)):
                    got[first + k] = (int(gone[a:b].sum()), int(shared[a:b].sum()))
            assert got == {i: (n, m) for i, _, n, _, _, m in _brute_spans(list(enumerate(texts)), length, passage)}


def test_difference_covers():
    for q in (2, 3, 5, 7, 11, 13, 17):
        cover, period = repeated_spans.difference_cover(q), q * q + q + 1
        assert len(cover) == q + 1 and len({int(a - b) % period for a in cover for b in cover}) == period


def test_packed_keys_and_counts():
    rng = np.random.default_rng(0)
    for n in (0, 1, 2, 1000):
        keys = np.unique(rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2))
        assert (chunks.unpack_keys(chunks.pack_keys(keys)) == keys).all()
    for top in (1, 300, 70_000, 1 << 40):
        counts = rng.integers(0, top, 50)
        assert (chunks.unpack_counts(chunks.pack_counts(counts)) == counts).all()


def _brute_simhash(text, shingle):
    import xxhash

    words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
    parts = [b" ".join(words[i : i + shingle]) for i in range(max(1, len(words) - shingle + 1))] if words else []
    hashes = [xxhash.xxh64(p, seed=42).intdigest() for p in parts]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash(docs, empty):
    got = simhash.simhash_classes(docs, radius=6).collect()
    prints = [(i, _brute_simhash(t, 3)) for i, t, *_ in DOCS]
    group = list(range(len(prints)))
    for a, b in itertools.combinations(range(len(prints)), 2):
        if (prints[a][1] ^ prints[b][1]).bit_count() <= 6:
            group = [min(group[a], group[b]) if g in (group[a], group[b]) else g for g in group]
    least = {g: min((prints[k][0] for k in range(len(prints)) if group[k] == g and prints[k][0] is not None), default=None) for g in group}
    want = sorted(repr((i, p, least[g])) for (i, p), g in zip(prints, group, strict=True))
    assert sorted(repr((r.doc_id, r.fp & (1 << 64) - 1, r.component_id)) for r in got) == want
    assert simhash.simhash_classes(empty).count() == 0


def test_forest_spans_all_links():
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 63, 6, dtype=np.uint64)
    some = np.unique(np.concatenate([base ^ np.uint64(1 << k) for k in range(5)] + [base]))
    left, right = some[::2], some[1::2]
    links = simhash.forest(left, right, 2, False)
    whole = np.concatenate([left, right])

    def classes(edges):
        label = list(range(len(whole)))
        for a, b in edges:
            label = [min(label[a], label[b]) if x in (label[a], label[b]) else x for x in label]
        return label

    every = [(a, len(left) + b) for a in range(len(left)) for b in range(len(right)) if int(left[a] ^ right[b]).bit_count() <= 2]
    assert classes(links) == classes(every) and len(links) < len(whole)


def test_near_dedup_keeps_one(docs):
    kept = [r.doc_id for r in simhash.near_dedup(docs).collect()]
    assert kept.count(1) == 1 and 2 not in kept and kept.count(9) == 1


def test_near_dedup_is_exact(spark, monkeypatch):
    """Groups are the components of Jaccard 0.8 or more on five-word shingles, brute force on 0.4 to 0.95."""
    rng = np.random.default_rng(8)
    texts = []
    for _ in range(60):
        base = [f"w{x}" for x in rng.integers(0, 50_000, int(rng.integers(30, 200)))]
        texts.append(" ".join(base))
        for share in (0.98, 0.93, 0.89, 0.87, 0.8, 0.75, 0.7, 0.6):
            n = int(len(base) * share)
            texts.append(" ".join(base[:n] + [f"v{x}" for x in rng.integers(0, 50_000, len(base) - n)]))
    texts += [texts[0] + " " + texts[0], "a b c d e f g h i", "a b c d e f g h"]
    sets = [{tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for w in (t.split() for t in texts)]
    group, similar = list(range(len(texts))), []
    for a, b in itertools.combinations(range(len(texts)), 2):
        both = len(sets[a] & sets[b])
        similar.append(both / len(sets[a] | sets[b]))
        if 5 * both >= 4 * len(sets[a] | sets[b]):
            group = [min(group[a], group[b]) if g in (group[a], group[b]) else g for g in group]
    assert sum(0.5 < x < 0.8 for x in similar) > 100 < sum(0.8 <= x < 0.95 for x in similar)
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    for size in (simhash.SET_BYTES, 20_000):
        monkeypatch.setattr(simhash, "SET_BYTES", size)
        assert sorted(r.doc_id for r in simhash.near_dedup(rows).collect()) == sorted(set(group))


def test_packing(docs, empty):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.default_tokenizer())
    rows = packing.pack(docs, length=64).collect()
    texts = Counter((i, tuple(tok.encode(t or "", add_special_tokens=False).ids) + (2,)) for i, t, *_ in DOCS)
    # Pieces that follow one another on the line of all ids make up the texts, each as often as it occurs.
    line = sorted(rows, key=lambda r: (r.sequence_id, r.offset))
    found, at = Counter(), 0
    while at < len(line):
        size, whole = line[at].doc_tokens, []
        while sum(r.length for r in whole) < size:
            assert line[at].start == sum(r.length for r in whole) and line[at].doc_id == (whole or line[at : at + 1])[0].doc_id
            whole.append(line[at])
            at += 1
        same = [
            (i, ids)
            for i, ids in texts
            if i == whole[0].doc_id and len(ids) == size and all(zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes()) == r.ids_crc32 for r in whole)
        ]
        assert len(same) == 1
        found[same[0]] += 1
    assert found == texts
    by_sequence = {}
    for r in rows:
        by_sequence.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for cuts in by_sequence.values():
        at = 0
        for offset, length in sorted(cuts):
            assert offset == at
            at += length
        assert at <= 64
    assert packing.pack(empty).count() == 0


@pytest.mark.parametrize("dims,bits", [(2, 4), (3, 3), (4, 2)])
def test_hilbert_neighbours_touch(dims, bits):
    cells = np.array(list(itertools.product(range(1 << bits), repeat=dims)))
    keys = packing.hilbert_key(cells, bits)
    assert sorted(keys) == list(range(len(cells)))
    assert (np.abs(np.diff(cells[np.argsort(keys)], axis=0)).sum(axis=1) == 1).all()


def test_token_cache_equals_the_tokenizer():
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.default_tokenizer())
    texts = ["It's, 3.14 ÉTÉ, naïve. x", "a,b. c!!, d.. ,", "don't Don'T é \x1c z", "", "...", "日本語. 5,", "a| |b | |", "naïve İstanbul ﬁn ǅ ß Ａ"]
    for t in texts:
        raw = b"".join(packing.token_bytes(t.encode(), packing.default_tokenizer()))
        assert np.frombuffer(raw, "<u4").tolist() == tok.encode(t, add_special_tokens=False).ids


def test_plain_words_go_to_the_whole_tokenizer_where_it_alters_them(tmp_path):
    import json

    from tokenizers import Tokenizer

    path = packing.default_tokenizer()
    assert packing.Words(path).plain.normalizer is None
    with open(path, encoding="utf-8") as file:
        spec = json.load(file)
    spec["normalizer"]["normalizers"].append({"type": "Replace", "pattern": {"String": "e"}, "content": "o"})
    other = tmp_path / "other.json"
    other.write_text(json.dumps(spec), encoding="utf-8")
    words = packing.Words(str(other))
    assert words.plain is words.tokenizer
    ids = words.ids([b"letter", b"even,", b"sweet"])
    assert np.frombuffer(ids, "<u4").tolist() == Tokenizer.from_file(str(other)).encode("letter even, sweet", add_special_tokens=False).ids


def _ids(path, texts, **column):
    """Ids of each text of a column, and those of the tokenizer."""
    import pyarrow as pa
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    found = [[] for _ in texts]
    for row, ids in packing.words_of(path).parts(*packing.ft.flat(pa.array(texts, **column))):
        found[row] += ids.tolist()
    return found, [tok.encode(t or "", add_special_tokens=False).ids for t in texts]


@pytest.mark.parametrize("text", ["H\u0331at T\u0308 T\u0344x J\u030cA\u0301", "a <|ENDOFTEXT|> b", "<|endoftext|>x. x<|startoftext|>### y."])
def test_lower_case_and_parting_alter_no_ids(text):
    from tokenizers import Tokenizer

    path = packing.default_tokenizer()
    ids = np.frombuffer(b"".join(packing.token_bytes(text.encode(), path)), "<u4").tolist()
    assert ids == Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids


def test_texts_in_stretches_equal_the_tokenizer(monkeypatch):
    monkeypatch.setattr(packing, "_tokenizers", {})
    monkeypatch.setattr(packing, "_STRETCH_BYTES", 200)
    monkeypatch.setattr(packing, "_LOOK", 16)
    monkeypatch.setattr(packing, "_AT_ONCE", 5)
    monkeypatch.setattr(packing, "_CACHE_ENTRIES", 100)
    rng = np.random.default_rng(9)
    signs = [*"aaabBcéÉßñžŽİıſŉ×÷ǅЖ日٣7", *".,'#&|<>-_`~", "'s", "'T", " ", " ", " ", " | ", "\n", "\t", "\x1c", "\x85", "\xa0", "\u0301", "Ａ", "ﬁ", "\U0001f600"]
    texts = ["".join(rng.choice(signs, n)) for n in (*rng.integers(0, 90, 300), 3000, 5000)]
    texts += [None, "", " ", "x" * 900, *("'" * k + "s" for k in range(3))]
    found, want = _ids(packing.default_tokenizer(), texts)
    assert found == want


def test_signs_after_words_are_looked_up_alone(monkeypatch):
    monkeypatch.setattr(packing, "_tokenizers", {})
    asked, fresh = [], packing.Words._fresh
    monkeypatch.setattr(packing.Words, "_fresh", lambda own, chunks: asked.extend(chunks) or fresh(own, chunks))
    text = "Word### word. wörter, WORD&&& wörter&&& word, wörter. 3.14, it's."
    assert b"".join(packing.token_bytes(text.encode(), packing.default_tokenizer()))
    assert sorted(asked) == sorted(x.encode() for x in ["word", "###", ".", "wörter", ",", "&&&", "3.14", "it's"])


def test_mixing_deviates_less_than_a_block(spark):
    weights = {"a": 5.0, "b": 3.0, "c": 1.3, "d": 0.2}
    shares = source_mixing.integer_shares(weights, 100)
    assert sum(shares.values()) == 100
    had = Counter()
    for slot, (s, _, at) in enumerate(sorted(source_mixing.one_period(shares), key=lambda x: x[2])):
        assert at == slot
        had[s] += 1
        assert all(abs(had[x] - (slot + 1) * shares[x] / 100) < 1 for x in shares)


def test_mixing_keeps_to_the_weights_over_many_periods(spark):
    """Within one block of the target weights themselves, however long the table."""
    for weights in ({"a": 1 / 3, "b": 2 / 3}, {"hot": 0.1396} | {f"s{k}": 0.8604 / 19 for k in range(19)}, {"a": 0.0002, "b": 0.9998}):
        total, had, slots = sum(map(Fraction, weights.values())), Counter(), 20_000
        exact = {s: Fraction(w) / total for s, w in weights.items()}
        laid = source_mixing.schedule(source_mixing.integer_weights(weights), dict.fromkeys(weights, slots))
        for slot, (s, j, at) in enumerate(itertools.islice(laid, slots)):
            assert at == slot and j == had[s] and j / exact[s] < slot + 1 <= -(-(j + 1) // exact[s])
            had[s] += 1
        assert all(abs(had[s] - slots * w) < 1 for s, w in exact.items())


def test_mixing_rows_keep_to_the_weights(spark, monkeypatch):
    monkeypatch.setattr(source_mixing, "STRETCH", 1500)
    docs = spark.range(6000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "a").otherwise("b").alias("source"))
    rows = sorted(source_mixing.mix_sources(docs, {"a": 1 / 3, "b": 2 / 3}, block=1).collect(), key=lambda r: r.mix_pos)
    assert sorted(r.doc_id for r in rows) == list(range(6000)) and len({r.slot for r in rows}) == 6000
    had = list(itertools.accumulate(r.source == "a" for r in rows))
    assert all(abs(n - (t + 1) / 3) < 1 + 1e-9 for t, n in enumerate(had))


def test_mixing_rows(docs, empty):
    rows = source_mixing.mix_sources(docs, block=2, period=20).collect()
    assert sorted(r.mix_pos for r in rows) == list(range(len(DOCS)))
    order = sorted(rows, key=lambda r: r.mix_pos)
    assert [r.slot for r in order] == sorted(r.slot for r in rows)
    assert Counter(r.source for r in rows) == Counter(s for *_, s in DOCS)
    assert source_mixing.mix_sources(empty).count() == 0
    again = source_mixing.in_mixed_order(docs)
    assert again.columns == docs.columns and again.count() >= len(DOCS)
    with pytest.raises(ValueError):
        source_mixing.mix_sources(docs, weights={"a": 1.0})


def test_blocks_of_mixing_have_one_size_at_any_size_of_the_table(spark):
    """Over 2^20 blocks, too: rows stand in the blocks in which they start."""
    from structmine.llm import source_mixing

    docs = spark.createDataFrame([(i, "a", (1 << 18) + 1) for i in range(5)], "doc_id long, source string, size long")
    rows = sorted(source_mixing.mix_sources(docs, block=1, size_col="size").collect(), key=lambda r: r.mix_pos)
    assert [r.block for r in rows] == [r.slot for r in rows] == [k * ((1 << 18) + 1) for k in range(5)]


def test_the_driver_gives_its_heap_back(spark, monkeypatch):
    """After a checkpoint a heap of over half its bound is collected, one below it is left alone."""
    from types import SimpleNamespace

    from structmine.llm import common

    done = []
    for total in (400, 600):
        heap = SimpleNamespace(totalMemory=lambda total=total: total, maxMemory=lambda: 1000)
        jvm = SimpleNamespace(Runtime=SimpleNamespace(getRuntime=lambda heap=heap: heap), System=SimpleNamespace(gc=lambda total=total: done.append(total)))
        common._shrink(SimpleNamespace(sparkContext=SimpleNamespace(_jvm=jvm)))
    assert done == [600]


def test_checkpoints_trim_what_the_driver_freed(spark):
    """Native memory that the driver's JVM has freed, in pieces between what it keeps, goes back to the system."""
    from pathlib import Path

    jvm = spark.sparkContext._jvm
    held = Path(f"/proc/{jvm.java.lang.ProcessHandle.current().pid()}/smaps_rollup")
    if not held.exists() or not common._trim(spark):
        pytest.skip("the JVM cannot trim its native memory, or it cannot be measured")
    some = [jvm.java.util.zip.Deflater() for _ in range(1500)]
    for i, one in enumerate(some):
        if i % 25:
            one.end()
    before = int(re.search(r"Pss_Anon:\s+(\d+)", held.read_text())[1])
    assert common.frozen(spark.range(3)).count() == 3
    after = int(re.search(r"Pss_Anon:\s+(\d+)", held.read_text())[1])
    for one in some:
        one.end()
    assert before - after > 50_000, (before, after)


def test_few_groups_join_like_many(spark, monkeypatch):
    from structmine.llm import common

    rows = spark.range(3000).selectExpr("id % 7 * (id % 3) AS k", "id")
    groups = rows.groupBy("k").count()
    want = sorted(rows.join(groups, "k").collect())
    assert sorted(common.join_groups(rows, groups, ["k"], "count").collect()) == want
    monkeypatch.setattr(common, "FEW_GROUPS", 0)
    assert sorted(common.join_groups(rows, groups, ["k"], "count").collect()) == want



def test_vector_search(spark):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(600, 10)).astype(np.float32)
    rows = [(i, x[i].tolist()) for i in range(600)] + [(700 + i, x[0].tolist()) for i in range(30)] + [(10_000 + i, x[1].tolist()) for i in range(500)]
    rows += [(800, None), (801, [0.0] * 10), (802, [float("nan")] + [1.0] * 9), (803, [None] + [1.0] * 9), (804, [1.0, 2.0]), (None, [1.0] * 10)]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("id", F.lit("clash"))
    got = {}
    for r in vector_search.search(vectors, vectors.filter("vec_id % 20 = 0"), rerank=60).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id))
    sound = [(i, np.array(v, np.float64)) for i, v in rows if i is not None and v and len(v) == 10 and None not in v and np.isfinite(v).all() and any(v)]
    hits = 0
    for q, v in sound:
        if q % 20 == 0:
            best = [i for _, i in sorted((-(w * v).sum(), i) for i, w in sound if i != q)[:20]]
            mine = [i for _, i in sorted(got[q])]
            hits += len(set(best) & set(mine)) / 20
            if q == 700:
                assert mine == best
    assert hits / len(got) >= 0.9
    assert vector_search.search(vectors.limit(0), vectors.limit(0)).count() == 0


def test_suffix_automaton_phrases():
    rng = np.random.default_rng(1)
    train = rng.integers(1, 4, 300).astype(np.uint8)
    known = language_id.automaton(train)
    for _ in range(20):
        text = rng.integers(1, 4 + int(rng.integers(0, 3)), int(rng.integers(1, 250))).astype(np.uint8)
        row = np.full((1, 256), language_id.PAD, np.uint8)
        row[0, : len(text)] = text
        assert int(language_id.phrases(row, *known)[0]) == _brute_phrases(text.tobytes(), train.tobytes())


def _brute_phrases(text, body):
    """Longest matches; a symbol that the body lacks ends its phrase and belongs to it."""
    count = at = 0
    while at < len(text):
        end = at
        while end < len(text) and text[at : end + 1] in body:
            end += 1
        at = end + 1 if end < len(text) and text[end : end + 1] not in body else end
        count += 1
    return count


def test_language_id_is_brute_force_cross_parsing(spark, monkeypatch):
    """Predictions and scores over whole texts and several scripts, against string search."""
    monkeypatch.setattr(language_id, "STRETCH", 1 << 14)
    base = {"en": WORDS, "ru": "река камень свет под никогда снова вода и порядок", "ja": "川の石と光の下で水は再び流れる", "xx": "re ka ka me nsv et po dn ik og da"}
    rng = np.random.default_rng(3)
    made = [(lang, " ".join(rng.permutation(t.split()).tolist()) + "! 7 " + t[: int(rng.integers(4, 30))]) for lang, t in base.items() for _ in range(6)]
    rows = [(k, t, lang) for k, (lang, t) in enumerate(made)] + [(100, "река never света 光 ünder", None), (101, "12 ...", None), (102, "光" * 300, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(2)
    got = {r.doc_id: r for r in language_id.identify(docs, F.col("doc_id") % 3 != 1).collect()}
    texts = {}
    for k, t, lang in rows:
        if lang and k % 3 != 1:
            texts.setdefault(lang, []).append(t)
    trained = language_id.train(texts)
    # Each language learns from the same rows whatever their order; brute force needs the order itself.
    monkeypatch.setattr(language_id, "train", lambda _: trained)
    got = {r.doc_id: r for r in language_id.identify(docs, F.col("doc_id") % 3 != 1).collect()}
    assert list(trained) == sorted(base)
    for k, t, _ in rows:
        s = language_id.symbols(t).tobytes()
        if not re.search(r"[^\W\d_]", t):
            assert got[k].lang_pred == "und" and got[k].score == 0
            continue
        rate = [_brute_phrases(s, x.tobytes()) * np.log2(len(x) + 1) / len(s) for x in trained.values()]
        best, second = np.argsort(rate, kind="stable")[:2]
        assert got[k].lang_pred == list(trained)[best] and abs(got[k].score - rate[second] / (rate[best] + rate[second])) < 1e-9
    assert all(got[k].lang_pred == lang for k, _, lang in rows if lang)


def test_language_tables_stay_within_their_bound(monkeypatch):
    monkeypatch.setattr(language_id, "TABLE_BYTES", 1 << 20)
    rng = np.random.default_rng(5)
    texts = {f"l{k}": ["".join(chr(int(c)) for c in rng.integers(0x4E00 + 40 * k, 0x4E28 + 40 * k, 2000)) for _ in range(3)] for k in range(30)}
    trained = language_id.train(texts)
    assert len(trained) == 30 and sum(language_id.automaton(t)[0].nbytes for t in trained.values()) <= 1 << 20


def test_language_id(spark, docs, empty):
    real = spark.read.parquet(f"{SF}/documents.parquet")
    learn = F.crc32(F.col("doc_id").cast("string")) % 4 != 2
    got = language_id.identify(real, learn).join(real.select("doc_id", "lang"), "doc_id").filter("held_out").collect()
    assert np.mean([r.lang == r.lang_pred for r in got]) > 0.95
    odd = {r.doc_id: r.lang_pred for r in language_id.identify(docs, F.col("doc_id") > 0).collect()}
    assert odd[4] == odd[5] == odd[6] == "und" and odd[9] == "fr"
    assert language_id.identify(empty, F.lit(True)).count() == 0


def test_quality(spark, docs, empty):
    real, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    scored = quality.score_quality(real, labels, quality.learn_rows()).join(labels, "doc_id").collect()
    held = [r for r in scored if r.held_out]
    base = np.mean([r.quality for r in held])
    assert np.mean([r.predicted == r.quality for r in held]) > max(base, 1 - base, 0.9) and len(held) > 15
    assert all(0 <= r.score <= 1 for r in scored)
    none = quality.score_quality(docs, labels.limit(0), quality.learn_rows()).collect()
    assert len(none) == len(DOCS) and {r.score for r in none} == {0.5}
    assert quality.score_quality(empty, labels, quality.learn_rows()).count() == 0


def test_quality_features_against_brute_force():
    """Each passage of a few awkward texts, counted in plain Python."""
    texts = [b"The  the cat, 3 cats!\nof of\n", b"", b"a b a b a b " * 200, "é\x00Ü|".encode() * 400, b" "]
    body = np.frombuffer(b"".join(texts), np.uint8)
    edges, counts = quality.passage_edges(np.cumsum([0, *map(len, texts)]))
    got = np.concatenate(list(quality.stretches(body, edges)))
    parts = [t[i : i + quality.PASSAGE] for t in texts for i in range(0, max(len(t), 1), quality.PASSAGE)]
    assert len(parts) == len(got) == counts.sum()
    for p, row in zip(parts, got, strict=True):
        words = p.split()
        n = max(len(words), 1)
        pairs = Counter((int(quality._CLASS[a]), int(quality._CLASS[b])) for a, b in zip(p, p[1:], strict=False))
        want = [np.sqrt(pairs[a, b] / max(len(p), 1)) for a in range(quality.CLASSES) for b in range(quality.CLASSES)]
        same = [sum(x == y for x, y in zip(words, words[g:], strict=False)) / n for g in (1, 2)]
        want += [*same, len(set(words)) / n, sum(map(len, words)) / n / 10, np.log1p(n) / 5, np.log1p(p.count(b"\n")) / 3]
        assert np.allclose(row, want, atol=1e-5)


def test_quality_training_draws_from_whole_texts():
    sizes = np.array([0, 10, quality.PASSAGE * 12, quality.PASSAGE * 100 + 7])
    starts, ends, drawn = quality._drawn(np.append(0, np.cumsum(sizes)))
    assert drawn.tolist() == [1, 1, 12, 12] and ends[-1] - starts[-1] <= quality.PASSAGE
    last = (starts[-12:] - sizes[:-1].sum()) // quality.PASSAGE
    assert last.tolist() == [k * 101 // 12 for k in range(12)]


@pytest.mark.parametrize("word", ["word ", "x"])
def test_long_texts_take_bounded_memory(word):
    """Arrays of a few times the text at most, for a text of 20 MB."""
    import tracemalloc

    import pyarrow as pa

    text = (word * (20_000_000 // len(word)))[:20_000_000]
    model = quality.Model(np.zeros(quality.WIDTH, np.float32), np.ones(quality.WIDTH, np.float32))
    steps = [
        lambda: model.scores(pa.array([text, None])),
        lambda: list(quality._bags(iter([pa.RecordBatch.from_arrays([pa.array([1]), pa.array([text])], ["y", "x"])]))),
        lambda: simhash.fingerprint(simhash.shingle_hashes(text.encode(), 3)),
    ]
    if word != "x":  # one chunk without white space goes to the tokenizer whole
        steps.append(lambda: sum(len(x) for x in packing.token_bytes(text.encode(), packing.default_tokenizer())))
    for step in steps:
        tracemalloc.start()
        step()
        assert tracemalloc.get_traced_memory()[1] < 150e6
        tracemalloc.stop()


def test_many_alike_but_not_similar_stay_apart():
    rng = np.random.default_rng(4)
    sets = [np.unique(np.concatenate([np.arange(k % 3, 84, dtype=np.uint64), rng.integers(100, 1 << 60, 12 + k % 9, dtype=np.uint64)])) for k in range(150)]
    sets += [np.append(x, x[-1] + np.uint64(1)) for x in sets[::5]]

    def tile(some):
        cells = [np.zeros(len(some), "<i8"), np.array([len(x) for x in some], "<i8")]
        nodes = np.array([next(k for k, x in enumerate(sets) if x is y) for y in some], "<i8")
        return simhash.SetTile(nodes.tobytes(), *(x.tobytes() for x in cells), b"".join(simhash.min_hashes(x, 64) for x in some), b"".join(x.tobytes() for x in some))

    def groups(edges):
        label = list(range(len(sets)))
        for a, b in edges:
            label = [min(label[a], label[b]) if x in (label[a], label[b]) else x for x in label]
        return label

    pairs = [(a, b) for a, b in itertools.combinations(range(len(sets)), 2) if 5 * (n := len(np.intersect1d(sets[a], sets[b]))) >= 4 * (len(sets[a]) + len(sets[b]) - n)]
    assert 30 <= len(pairs) and len(set(groups(pairs))) > 100
    least, one, two = Fraction(4, 5), tile(sets[:100]), tile(sets[100:])
    assert groups(simhash.similar(tile(sets), None, least)) == groups(pairs)
    parts = simhash.similar(one, None, least) + simhash.similar(two, None, least) + simhash.similar(one, two, least)
    assert groups(parts) == groups(pairs)


def test_rows_are_judged_one_by_one(spark, monkeypatch):
    """Rows without an identifier, or that share one, stay unless their own text is low or repeated."""
    one, two, three = (" ".join(f"{x}{k}" for k in range(40)) for x in "abc")
    rows = [(None, one), (None, two), (None, two), (5, three), (5, "low"), (5, one), (6, "low"), (7, three)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    kept = sorted(simhash.near_dedup(docs).collect(), key=repr)
    assert kept == sorted([(None, two), (5, three), (5, "low"), (5, one)], key=repr)

    class Short:
        scores = staticmethod(lambda column: np.array([len(t.as_py().split()) > 10 for t in column], float))

    monkeypatch.setattr(quality, "train", lambda *_: (Short, 0.5))
    good = quality.keep_good(docs, docs.limit(0), quality.learn_rows()).collect()
    assert sorted(good, key=repr) == sorted([r for r in rows if r[1] != "low"], key=repr)


def test_quality_gradient():
    rng = np.random.default_rng(0)
    x, counts, y = rng.normal(size=(9, quality.WIDTH)).astype(np.float32), np.array([2, 4, 3]), np.array([1.0, 0.0, 1.0])
    model = quality.Model(np.zeros(quality.WIDTH), np.ones(quality.WIDTH))
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    loss = lambda: -np.mean(np.log(np.where(y == 1, p := model.forward(x, counts)[0], 1 - p)))
    prob, kept = model.forward(x, counts)
    for name, g in model.gradient(prob, y, kept).items():
        at = np.unravel_index(np.argmax(np.abs(g)), g.shape)
        model.p[name][at] += 1e-5
        up = loss()
        model.p[name][at] -= 2e-5
        assert abs((up - loss()) / 2e-5 - g[at]) < 1e-3 * max(1, abs(g[at]))
        model.p[name][at] += 1e-5


def test_lm_score(docs, empty):
    got = {(r.doc_id, r.n_words): r.score for r in lm_score.score_texts(docs).collect()}
    assert got[4, 0] is None and got[6, 0] is None
    words = [re.findall(rb"[^\x20\x09-\x0D]+", (t or "").encode().lower()) for _, t, *_ in DOCS]
    c = Counter(tuple(w[k : k + n]) for w in words for n in (1, 2, 3) for k in range(len(w) - n + 1))
    total = sum(map(len, words))

    def s(gram):
        if len(gram) == 1:
            return c[gram] / total
        return c[gram] / c[gram[:-1]] if c[gram] >= 2 else 0.4 * s(gram[1:])

    for (i, *_), w in zip(DOCS, words, strict=True):
        if w:
            want = np.mean([np.log10(s(tuple(w[max(0, k - 2) : k + 1]))) for k in range(len(w))])
            assert abs(got[i, len(w)] - want) < 1e-9
    assert lm_score.score_texts(empty).count() == 0


def test_ngrams_of_long_texts_in_parts(monkeypatch):
    rng = np.random.default_rng(0)
    texts = [b" ".join(b"w%d" % x for x in rng.integers(0, 30, n)) for n in (0, 1, 2, 5, 40, 200, 3)] + [b"   ", b"x" * 500, b"a " + b"y" * 300 + b" b c"]
    row = {"body": chunks._squeeze(b"".join(texts)), "ends": np.cumsum([0, *map(len, texts)]).astype("<i8").tobytes()}
    whole = [lm_score._keys(n)(row) for n in (1, 2, 3)]
    monkeypatch.setattr(chunks.pieces, "__defaults__", (1, 0, 1))
    for size in (1, 5, 17, 64, 300):
        monkeypatch.setattr(lm_score, "LONG", size)
        assert all((lm_score._keys(n)(row) == k).all() for n, k in enumerate(whole, 1))


def test_lm_score_of_a_text_in_parts(spark):
    rng = np.random.default_rng(6)
    words = [f"word{x}" for x in rng.integers(0, 3000, 150_000)]
    assert len(" ".join(words)) > 2 * lm_score.LONG
    got = lm_score.score_texts(spark.createDataFrame([(1, " ".join(words)), (2, " ".join(words[:50]))], "doc_id long, text string")).collect()
    both = [words, words[:50]]
    c = Counter(tuple(w[k : k + n]) for w in both for n in (1, 2, 3) for k in range(len(w) - n + 1))
    total = sum(map(len, both))

    def s(gram):
        if len(gram) == 1:
            return c[gram] / total
        return c[gram] / c[gram[:-1]] if c[gram] >= 2 else 0.4 * s(gram[1:])

    for r, w in zip(sorted(got), both, strict=True):
        assert r.n_words == len(w) and abs(r.score - np.mean([np.log10(s(tuple(w[max(0, k - 2) : k + 1]))) for k in range(len(w))])) < 1e-9


def test_running_total_spans_partitions(spark):
    rows = spark.range(1000).select((F.col("id") % 3).alias("g"), F.col("id").alias("o"), F.lit(2).cast("long").alias("size"))
    got = common.running_total(rows, ["g"], ["o"], "size", "before").collect()
    assert all(r.before == 2 * (r.o // 3) for r in got)
