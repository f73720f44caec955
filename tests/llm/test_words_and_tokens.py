import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from dualmix.llm import common, edits, grammar, packing
from dualmix.llm import tokens
from dualmix.llm.tokens import encoder, tokenizer_path

ODD = ["", " ", "a  b", "x\n\n\ny \t z  ", "it's  'll we'll\n 's", "é ́x", "\x1c a \x1f", "a  b  　c ", "İI ΑΣ.", "a<|endoftext|>,b", "1 234 5.5  \n", "\r\n a \r\nb"]


def test_word_bounds_match_split():
    texts = ["", " a b\t c", "x", "\x0b\x0cyy z\n", "a", "b"]
    data, off = common.text_bytes(pa.array([*texts, None]))
    starts, ends, first = common.word_bounds(data, off)
    found = [[data[a:b].tobytes() for a, b in zip(starts[x:y], ends[x:y])] for x, y in zip(first[:-1], first[1:])]
    assert found == [t.encode().split() for t in texts] + [[]]


def test_span_hash_depends_on_content_only():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 3, 300).astype(np.uint64)
    i, j = np.meshgrid(np.arange(0, 290), np.arange(1, 9))
    a, b = i.ravel(), (i + j).ravel()
    h = common.span_hash(x, a, b)
    seen = {}
    for s, e, v in zip(a, b, h):
        assert seen.setdefault(int(v), tuple(x[s:e])) == tuple(x[s:e])
    assert len(seen) == len({tuple(x[s:e]) for s, e in zip(a, b)})


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_chunked_ids_are_the_tokenizers(name):
    enc = encoder(tokenizer_path(name))
    random.seed(1)
    texts = ODD + ["".join(random.choice(" \n\t  ab'sé1.!\x1c\u0107") for _ in range(random.randint(0, 14))) for _ in range(1500)]
    ids, bounds = enc.encode(pa.array(texts))
    for k, e in enumerate(enc.tok.encode_batch(texts, add_special_tokens=False)):
        assert list(ids[bounds[k] : bounds[k + 1]]) == [*e.ids, 2], repr(texts[k])


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 64), max_size=60))
def test_packing_places_every_document(sizes):
    counts = np.bincount(sizes, minlength=65) if sizes else np.zeros(65, int)
    patterns = packing.pack_histogram(counts, 64)
    got = sum((n * np.bincount(b, minlength=65) for b, n in patterns), np.zeros(65, int))
    assert (got == counts).all() and all(sum(b) <= 64 for b, _ in patterns)
    assert sum(n for _, n in patterns) <= max(1, 1.34 * -(-sum(sizes) // 64) + 1) or max(sizes) > 21


def test_two_fit_beats_greedy():
    counts = np.zeros(11, int)
    counts[[6, 3, 5, 2]] = 1, 2, 0, 2
    assert sum(n for _, n in packing.pack_histogram(counts, 10)) == 2  # 6+2+2, 3+3: greedy 6+3 leaves a gap of 1
    assert sorted(packing.pack_histogram(counts, 10)[0][0]) == [2, 2, 6]


@pytest.mark.parametrize("size,expected", [(3, [(0, 3)]), (8, [(0, 8)]), (9, [(0, 1), (1, 8)]), (24, [(0, 8), (8, 8), (16, 8)])])
def test_only_first_piece_is_shorter(size, expected):
    assert list(packing.cut(size, 8)) == expected


def _docs(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string, n string, sequence_id int")


ROWS = [(1, "one two three", "x", 1), (2, None, None, None), (3, "", "x", 1), (3, "", "x", 1), (None, "no id", "x", 1), (9, "long words " * 2000, "x", 1)]


def test_pack_query(spark):
    got = packing.pack(_docs(spark, ROWS), tokenizer_path("byte_bpe_50k.json")).toPandas()
    enc = encoder(tokenizer_path("byte_bpe_50k.json"))
    ids = np.array(enc.tok.encode("long words " * 2000).ids + [2], "<u4")
    big = got[got.doc_id == 9].sort_values("piece")
    assert [zlib.crc32(ids[s : s + n].tobytes()) for s, n in zip(big.start, big.length)] == list(big.ids_crc32)
    assert got.length.sum() == len(ids) + 4 + 1 + 1 + 1 + 3
    placed = got.sort_values(["sequence_id", "offset"])
    assert ((placed.groupby("sequence_id").length.cumsum() - placed.length) == placed.offset).all()
    assert placed.groupby("sequence_id").length.sum().max() <= 1024
    assert packing.pack(_docs(spark, []), tokenizer_path("byte_bpe_50k.json")).count() == 0


def test_grammar_round_trip(spark):
    low = -(1 << 63)
    marked = "a<|endoftext|>, B<|startoftext|>  c <|endoftex"
    rows = [*ROWS, (None, None, "y", 2), (None, "no id either", "y", 2), (low, "least id", "y", 2), (4, marked, "y", 2), (4, "tie", "y", 2), (10, "aaa" * 9000 + " é" * 900, "y", 2)]
    got = grammar.round_trip(_docs(spark, rows), tokenizer_path("word_bpe_49k.json")).orderBy("start").toPandas()
    assert list(got.start) == [0, *got.n_tokens.cumsum()[:-1]]
    assert got.doc_id.isna().sum() == 3 and got.doc_id[:3].isna().all()  # rows without an id lead
    assert list(got.doc_id[3:].astype("int64")) == [low, 1, 2, 3, 3, 4, 4, 9, 10]
    plain = Tokenizer.from_file(tokenizer_path("word_bpe_49k.json"))
    want = [np.array(plain.encode(t or "", add_special_tokens=False).ids + [2], "<u4") for _, t, _, _ in rows]
    names = [float(d) if d is not None else -1.0 for d, *_ in rows]
    assert sorted(zip(got.doc_id.fillna(-1), got.n_tokens, got.ids_crc32)) == sorted((n, len(w), zlib.crc32(w.tobytes())) for n, w in zip(names, want))
    assert grammar.round_trip(_docs(spark, []), tokenizer_path("word_bpe_49k.json")).count() == 0


def test_grammar_takes_a_tokenizer_of_any_size(spark):
    got = grammar.round_trip(_docs(spark, ROWS), tokenizer_path("byte_bpe_50k.json")).toPandas()  # ids from 49,408 on
    plain = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    assert got.n_tokens.sum() == sum(len(plain.encode(t or "", add_special_tokens=False).ids) + 1 for _, t, _, _ in ROWS)
    ids = np.array([70_000, 49_408, 70_000, 49_408, 5], np.uint32)
    assert (grammar.Block(grammar.dump([1], ids, np.array([0, 5]), 70_001)).ids() == ids).all()


def test_grammar_random_access():
    rng = np.random.default_rng(3)
    parts = [np.append(np.tile(rng.integers(0, 9, 5), rng.integers(1, 60)), 2) for _ in range(40)]
    ids, bounds = np.concatenate(parts).astype(np.uint32), np.append(0, np.cumsum([len(p) for p in parts]))
    payload = grammar.dump(list(range(40)), ids, bounds, 9)
    block = grammar.Block(payload)
    assert len(payload) < ids.nbytes / 2 and len(block.pairs) > 5
    assert (block.ids() == ids).all()
    for a, b in [(0, 1), (5, 900), *zip(bounds[:-1], bounds[1:])]:
        assert (block.ids(a, b) == ids[a:b]).all()


@settings(max_examples=200, deadline=None)
@given(st.lists(st.lists(st.integers(0, 3), min_size=1, max_size=60), min_size=1, max_size=5))
def test_no_pair_repeats_in_a_compressed_block(texts):
    ids, bounds = np.concatenate(texts).astype(np.uint32), np.append(0, np.cumsum([len(t) for t in texts]))
    seq, ends, pairs, rounds = grammar.compress(ids, bounds, 4)
    places = {}
    for a, b in zip(ends[:-1], ends[1:]):  # a pair may only stand twice where it overlaps itself
        for i in range(a, b - 1):
            places.setdefault((seq[i], seq[i + 1]), []).append(i)
    assert all(p[-1] - p[0] <= 1 for p in places.values())
    assert len({tuple(p) for p in pairs.tolist()}) == len(pairs)  # no two symbols for one pair
    assert all((pairs[a:b] < 4 + a).all() for a, b in zip(rounds[:-1], rounds[1:]))
    assert (grammar.Block(grammar.dump([None] * len(texts), ids, bounds, 4)).ids() == ids).all()


def test_the_most_frequent_pair_goes_first():
    ids = np.array([1, 2, 3] * 10 + [2, 3] * 10 + [1, 4, 1, 4], np.uint32)  # 2 3 twenty times, 1 2 ten times
    _, _, pairs, _ = grammar.compress(ids, np.array([0, len(ids)]), 5)
    assert pairs[0].tolist() == [2, 3] and [1, 4] in pairs.tolist() and [1, 5] in pairs.tolist()
    seq, _, pairs, _ = grammar.compress(np.zeros(1 << 12, np.uint32), np.array([0, 1 << 12]), 1)
    assert len(pairs) <= 12 and len(seq) <= 2


def test_edits_equal_recounting(spark):
    enc = encoder(tokenizer_path("byte_bpe_50k.json"))
    random.seed(3)
    alphabet = " \n\t ab'sé1.!, x"
    rows, want = [], []
    for k in range(300):
        s = "".join(random.choice(alphabet) for _ in range(random.randint(0, 40)))
        rows.append((k, s, changes := []))
        for _ in range(random.randint(0, 5)):
            a, new = random.randint(0, len(s) + 2), "".join(random.choice(alphabet) for _ in range(random.choice([0, 1, 2, 8])))
            b = a + random.choice([0, 0, 1, 3, 10])
            changes.append((a, b, new))
            a = min(a, len(s))
            s = s[:a] + new + s[min(max(b, a), len(s)) :]
        want.append((k, len(changes), len(enc.tok.encode(s, add_special_tokens=False).ids), len(s)))
    df = spark.createDataFrame([*rows, (900, None, None)], "doc_id long, text string, edits array<struct<start:long,stop:long,text:string>>")
    got = edits.recount(df, tokenizer_path("byte_bpe_50k.json")).orderBy("doc_id").toPandas()
    assert [tuple(r) for r in got[["doc_id", "n_edits", "n_tokens_edited", "n_chars_edited"]].to_numpy()] == [*want, (900, 0, 0, 0)]


def _tree(text, enc):
    data, off = common.text_bytes(pa.array([text]))
    starts, begin, stop = enc.chunks(data, off)
    bounds = np.append(starts, len(data))
    char = np.append(0, np.cumsum((data & 0xC0) != 0x80))
    return edits.PieceTree(data.tobytes(), bounds, np.diff(char[bounds]), stop - begin, enc)


def test_edits_encode_little():
    enc = encoder(tokenizer_path("byte_bpe_50k.json"))
    text = "some words, and more of them. " * 5000
    tree = _tree(text, enc)
    tree.replace(70_000, 70_010, "new")
    assert tree.encoded < 60 and tree.chars == len(text) - 7


def test_edits_at_one_place_and_after_a_large_one_encode_little():
    enc = encoder(tokenizer_path("byte_bpe_50k.json"))
    text = "so she said, é: some words and more of them.\n" * 500
    tree = _tree(text, enc)
    for k in range(1000):  # typed at one place
        new = "the quick brown fox, "[k % 21]
        at = 9000 + k
        text = text[:at] + new + text[at:]
        tree.replace(at, at, new)
    assert tree.encoded < 1000 * (1 + 4 * 16)
    big = "another paragraph of it; " * 3600
    text = text[:5000] + big + text[5300:]
    was = tree.encoded
    tree.replace(5000, 5300, big)
    assert tree.encoded - was < len(big) + 64
    was = tree.encoded
    for k in range(1000):
        at = 5000 + k * 83
        text = text[:at] + "x" + text[at + 1 :]
        tree.replace(at, at + 1, "x")
    assert tree.encoded - was < 1000 * (1 + 4 * 16)
    assert tree.between(0, tree.chars) == text
    assert tree.tokens == len(enc.tok.encode(text, add_special_tokens=False).ids)
    assert tree.sums[tree.room : 2 * tree.room].sum(0).tolist() == tree.sums[1].tolist()
    tree.replace(0, len(text), "")
    assert (tree.chars, tree.tokens, tree.pieces) == (0, 0, 0)
    tree.replace(0, 5, "new text")
    assert tree.between(0, 8) == "new text" and tree.tokens == len(enc.tok.encode("new text").ids)


def test_recount_of_odd_tables(spark):
    kind = "doc_id long, text string, edits array<struct<start:long,stop:long,text:string>>, n int, n_tokens string"
    long = "and more words, " * 30_000
    many = [(int(a), int(a) + 2, "new one") for a in np.random.default_rng(2).integers(0, 400_000, 300)]
    rows = [(1, "some text", [(0, 4, None)], 1, "x")] * 3 + [(None, "no id", None, 1, "x"), (2, None, [(5, 9, "put in")], 1, "x"), (3, "", [], 1, "x"), (4, long, many, 1, "x")]
    got = edits.recount(spark.createDataFrame(rows, kind), tokenizer_path("byte_bpe_50k.json")).toPandas()
    plain = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    for a, b, new in many:
        long = long[:a] + new + long[b:]
    size = lambda t: len(plain.encode(t, add_special_tokens=False).ids)
    want = {1: size(" text"), 2: size("put in"), 3: 0, 4: size(long)}
    assert len(got) == 7 and (got.doc_id == 1).sum() == 3 and got.doc_id.isna().sum() == 1
    assert all(want[int(d)] == n for d, n in zip(got.doc_id, got.n_tokens_edited) if d == d)
    assert int(got[got.doc_id == 4].n_chars_encoded.iloc[0]) < 300 * 80
    assert edits.recount(spark.createDataFrame([], kind), tokenizer_path("byte_bpe_50k.json")).count() == 0


MARKED = ["<|endoftext|>", "a<|endoftext|>,b", "a  <|endoftext|>  b\n<|startoftext|>", "x <|EndOfText|> <|endoftext", "|><|endoftext|", ">", "<|startoftext|><|endoftext|><|endoftext|>", "é  \n<|endoftext|>\n it's", "<|<|endoftext|>|>"]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_added_tokens_in_texts_are_one_id_as_for_the_library(name):
    plain = Tokenizer.from_file(tokenizer_path(name))
    random.seed(4)
    bits = ["<|endoftext|>", "<|startoftext|>", "<|", "|>", "<|endoftext", "a", " ", "  ", "\n", ",", "Bé", "<|ENDOFTEXT|>"]
    texts = MARKED + ["".join(random.choices(bits, k=random.randint(1, 9))) for _ in range(1000)]
    ids, bounds = encoder(tokenizer_path(name)).encode(pa.array(texts))
    for k, e in enumerate(plain.encode_batch(texts, add_special_tokens=False)):
        assert list(ids[bounds[k] : bounds[k + 1]]) == [*e.ids, 2], repr(texts[k])


def test_edits_that_make_or_break_added_tokens(spark):
    plain = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    random.seed(5)
    bits = ["<|endoftext|>", "<|endoftextx|>", "<x|endoftext|>", "<|endo", "ftext|>", "<|end of text|>", "a", " ", "  ", "\n", ",", "word"]
    rows, want = [], []
    for k in range(400):
        s = "".join(random.choices(bits, k=random.randint(1, 9)))
        rows.append((k, s, changes := []))
        for _ in range(random.randint(1, 6)):
            a, new = random.randint(0, len(s)), random.choice(["", "", "x", "<", "|>", "<|endo", " "])
            b = a + random.choice([0, 1, 1, 2, 5])
            if random.random() < 0.3 and "x" in s:
                a, new = s.index("x"), ""
                b = a + 1
            changes.append((a, b, new))
            s = s[:a] + new + s[b:]
        want.append((k, len(plain.encode(s, add_special_tokens=False).ids), len(s)))
    df = spark.createDataFrame(rows, "doc_id long, text string, edits array<struct<start:long,stop:long,text:string>>")
    got = edits.recount(df, tokenizer_path("byte_bpe_50k.json")).orderBy("doc_id").toPandas()
    assert [tuple(r) for r in got[["doc_id", "n_tokens_edited", "n_chars_edited"]].to_numpy()] == want


def test_a_short_text_is_cut_and_counted_as_a_long_one_and_leaves_the_kept_chunks_alone():
    enc = encoder(tokenizer_path("byte_bpe_50k.json"))
    random.seed(11)
    bits = [" ", "\n", "\t", "a", "'s", "é", "…", "1", ".", "!", "　", " ", "word", " the", "\r", "_", "{", "~", "@", "[", "`", "/", "<|endoftext|>"]
    for _ in range(2000):
        raw = "".join(random.choices(bits, k=random.randint(0, 12))).encode()
        data = np.frombuffer(raw, np.uint8)
        starts, begin, end = enc.chunks(data, np.array([0, len(raw)]))
        bounds = np.append(starts, len(raw))
        chars = [len(raw[a:b].decode()) for a, b in zip(bounds[:-1], bounds[1:])]
        assert tuple(map(list, enc.few(raw))) == (chars, (end - begin).tolist(), bounds.tolist())
    tree = _tree("some words, and more of them. " * 50, enc)
    kept, room = len(enc.kept), tree.room
    for k in range(40):  # new words at places far apart
        tree.replace(31 * k, 31 * k + 2, f"qzx{k}wv")
    assert len(enc.kept) == kept and tree.room == room
    assert tree.tokens == len(enc.tok.encode(tree.between(0, tree.chars), add_special_tokens=False).ids)


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_a_mark_after_an_accented_letter_is_a_chunk_of_its_own(name):
    enc = encoder(tokenizer_path(name))
    data, off = common.text_bytes(pa.array(["été, ÷, ×. ÿ!"]))
    starts, _, _ = enc.chunks(data, off)
    assert [data[a:b].tobytes().decode() for a, b in zip(starts, [*starts[1:], len(data)])] == ["été", ",", " ÷,", " ×.", " ÿ", "!"]
    random.seed(17)
    bits = ["é", "É", "ß", "ÿ", "÷", "×", "é", "́", "̸", "=", "<", ".", "'s", "…", "a", " ", "\n", "ñ", "Å", "1", "<|endoftext|>"]
    texts = ["".join(random.choices(bits, k=random.randint(0, 14))) for _ in range(3000)]
    ids, bounds = enc.encode(pa.array(texts), None)
    assert [ids[a:b].tolist() for a, b in zip(bounds[:-1], bounds[1:])] == [e.ids for e in enc.tok.encode_batch(texts, add_special_tokens=False)]


def test_pairs_that_only_overlap_themselves_are_left_out_at_once(monkeypatch):
    ids = np.concatenate([np.array([x, x, x, 900 + x], np.uint32) for x in range(300)])  # each twice, one place only
    calls, places = [], grammar.Pairs._places
    monkeypatch.setattr(grammar.Pairs, "_places", lambda self, codes: calls.append(1) or places(self, codes))
    seq, _, pairs, _ = grammar.compress(ids, np.array([0, len(ids)]), 2000)
    assert (seq == ids).all() and not len(pairs) and len(calls) < 10


def test_chunks_met_before_are_found_without_their_bytes_objects(monkeypatch):
    enc, asked, values = tokens.Encoder(tokenizer_path("word_bpe_49k.json")), [], tokens._values
    monkeypatch.setattr(tokens, "_values", lambda arr: asked.append(len(arr)) or values(arr))
    long = "ab" * 40
    texts = pa.array([f"{' '.join(f'w{chr(97 + i % 26)}{chr(97 + i // 26)}' for i in range(300))} {long}"])
    first, _ = enc.encode(texts)
    again, _ = enc.encode(texts)
    assert (first == again).all() and asked[0] > 300 and asked[1:] == [1]  # of the second text only the long chunk


@pytest.mark.parametrize("crowded", [False, True])
def test_numbered_chunks_are_told_apart_by_all_their_bytes(monkeypatch, crowded):
    if crowded:
        monkeypatch.setattr(tokens.Numbered, "_slots", lambda self, words: np.full(len(words), 3))
    random.seed(23)
    keys = {b"\0" * n for n in range(1, 24)} | {b"a" * n for n in range(1, 40)} | {b"a" * n + b"\0" for n in range(1, 30)} | {b"\xff" * n for n in range(1, 30)}
    keys = list(keys | {bytes(random.choices(b"ab\0\xff", k=random.randint(1, 24))) for _ in range(300)})
    known, lacking = keys[: len(keys) // 2], keys[len(keys) // 2 :]
    held = tokens.Numbered(16)
    for i in range(0, len(known), 7):
        held.add(known[i : i + 7])
    asked = [*known, *lacking, *known[::-1]]
    size = np.array([len(k) for k in asked])
    got = held.find(b"".join([*asked, bytes(24)]), np.cumsum(size) - size, size)
    want = {k: i for i, k in enumerate(known) if len(k) <= 23}
    assert got.tolist() == [want.get(k, -1) for k in asked]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_ids_stay_the_tokenizers_while_chunks_are_forgotten(name):
    enc = tokens.Encoder(tokenizer_path(name), limit=200)
    random.seed(29)
    word = lambda: "".join(random.choices("abcé,.1İ", k=random.choice([1, 2, 3, 9, 30])))
    for _ in range(12):
        texts = [" ".join(word() for _ in range(random.randint(0, 40))) for _ in range(10)]
        ids, bounds = enc.encode(pa.array(texts), None)
        assert [ids[a:b].tolist() for a, b in zip(bounds[:-1], bounds[1:])] == [e.ids for e in enc.tok.encode_batch(texts, add_special_tokens=False)]
