import hashlib
import random
import sys

import pytest
from tokenizers import Tokenizer

from cellgraph.llm import bpe


@pytest.fixture(scope="module")
def machine():
    return bpe.transducer(open(bpe.default_path(), encoding="utf-8").read())


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(bpe.default_path())


def texts():
    rng = random.Random(5)
    plain = ["", " ", "  ", "\n\n a", "a  b", "don't we'll I'm 've", "<|endoftext|>", "x<|endoftext|>y <|endo", "ñandú ciónmente", "日本語のテキスト", "🙂🙂 a🙂", " x\u0085y\x1c\x1dz", "½²Ⅷ ٣", "a" * 9000, "the" * 5000, " " * 6000 + "x", "-" * 7000, "1" * 6000, "\x00\x01"]
    alphabet = "abcdefgh tion the é ñ\n\t'0123.,;<|>endoftx-_日🙂 "
    plain += ["".join(rng.choice(alphabet) for _ in range(rng.randrange(1, 400))) for _ in range(300)]
    plain += ["".join(chr(c) for c in (rng.randrange(1, sys.maxunicode) for _ in range(60)) if not 0xD800 <= c < 0xE000) for _ in range(200)]
    plain += ["".join(rng.choice("ntheaior") for _ in range(rng.randrange(5000, 12000))) for _ in range(3)]
    return plain


def test_same_ids_as_the_library(machine, library):
    for text in texts():
        assert list(machine.encode(text)) == library.encode(text, add_special_tokens=False).ids, text[:80]


def test_stream_in_chunks_gives_the_same_ids(machine):
    rng = random.Random(9)
    for text in texts():
        at, chunks = 0, []
        while at < len(text):
            n = rng.choice([1, 2, 7, 50, 999])
            chunks.append(text[at : at + n])
            at += n
        assert list(bpe.unpack(b"".join(machine.encode_stream(chunks)))) == list(machine.encode(text)), text[:80]


def test_long_texts_pass_in_chunks(machine, library, monkeypatch):
    """Query and pipeline take texts chunk by chunk: the same ids, and never more at once than a chunk's."""
    monkeypatch.setattr(bpe, "CHUNK", 64)
    for text in texts():
        got = list(machine.encode_text(text))
        assert list(bpe.unpack(b"".join(got))) == library.encode(text, add_special_tokens=False).ids, text[:80]
        assert len(text) <= 64 or max(map(len, got)) <= 4 * (bpe.WINDOW + 1000)
    prose = "Some words of a text that goes on. " * 20_000
    monkeypatch.setattr(bpe, "CHUNK", 1000)
    assert max(len(g) for g in machine.encode_text(prose)) < 4 * 1100


def merged(word, ranks):
    """BPE as it is defined: the earliest merge first, leftmost first."""
    parts = list(word)
    while True:
        pairs = [(ranks[a, b], i) for i, (a, b) in enumerate(zip(parts, parts[1:])) if (a, b) in ranks]
        if not pairs:
            return parts
        i = min(pairs)[1]
        parts[i : i + 2] = [parts[i] + parts[i + 1]]


def test_two_merges_to_one_token_are_refused():
    import json

    spec = {"model": {"vocab": {"a": 0, "aa": 1, "aaa": 2}, "merges": ["a a", "aa a", "a aa"]}}
    with pytest.raises(ValueError, match="merge"):
        bpe.MergeList(json.dumps(spec))


def test_lookahead_suffices_for_every_string_over_small_merge_lists():
    """All strings of up to ten letters over two letters: the encoder gives what the definition gives, and a token that ends
    the lookahead or more before the end of a beginning is a token of the whole.
    """
    import itertools
    import json

    rng, tested = random.Random(11), 0
    for _ in range(25):
        tokens, ranks = ["a", "b"], {}
        for _ in range(200):
            x, y = rng.choice(tokens), rng.choice(tokens)
            if x + y not in tokens and len(x + y) <= 4 and len(ranks) < 6:
                ranks[x, y] = len(ranks)
                tokens.append(x + y)
        vocab = {t: i for i, t in enumerate(tokens)}
        m = bpe.MergeList(json.dumps({"model": {"vocab": vocab, "merges": [f"{a} {b}" for a, b in ranks]}}))
        ends = {}
        for n in range(1, 11):
            for word in map("".join, itertools.product("ab", repeat=n)):
                parts = merged(word, ranks)
                assert m.encode_bytes(word.encode()) == [vocab[t] for t in parts], (word, ranks)
                ends[word] = list(itertools.accumulate(map(len, parts)))
                for cut in range(m.lookahead + 1, n):
                    stable = [e for e in ends[word[:cut]] if e <= cut - m.lookahead]
                    assert ends[word][: len(stable)] == stable, (word, cut, ranks)
                    tested += len(stable)
    assert tested > 1000


def test_windows_agree_with_one_go(machine):
    rng = random.Random(3)
    for _ in range(5):
        piece = "".join(rng.choice("antheriosl") for _ in range(15000)).encode()
        assert machine.merges.encode_piece(piece) == machine.merges.encode_bytes(piece)


def test_decoding(machine, library):
    for text in texts():
        ids = machine.encode(text)
        assert "".join(machine.decode_stream(bpe.parts(bpe.pack(ids), 40))) == library.decode(list(ids), skip_special_tokens=False)
    broken = [machine.merges.ids[bytes([b])] for b in (0xE6, 0x97, 0x41, 0xFF)]
    assert "".join(machine.decode_stream(bpe.parts(bpe.pack(broken), 4))) == library.decode(broken, skip_special_tokens=False)


def test_operator(spark, library):
    rows = [(1, "a b"), (2, None), (None, ""), (1, "a b"), (3, "x<|endoftext|>" * 3)]
    df = spark.createDataFrame([(i, t, "z") for i, t in rows], "doc_id long, text string, ids string")
    coded = bpe.encode_texts(df)
    back = {(r.doc_id, r.text) for r in bpe.decode_ids(coded.drop("text")).collect()}
    assert back == {(i, t or "") for i, t in rows}
    got = sorted(map(tuple, bpe.round_trip(df, "doc_id").collect()), key=str)
    want = []
    for i, t in rows:
        ids = library.encode(t or "", add_special_tokens=False).ids
        want.append((i, len(ids), hashlib.sha256(b"".join(x.to_bytes(4, "little") for x in ids)).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == sorted(want, key=str)
    assert bpe.round_trip(df.limit(0), "doc_id").count() == 0


def plainly(m, piece):
    """The walk as it is defined: every length at every place, longest first, and steps back."""
    def walk(pos, last):
        if pos == len(piece):
            return []
        for to in range(len(piece), pos, -1):
            t = m.ids.get(piece[pos:to])
            if t is not None and m.seam_holds(last, t) and (rest := walk(to, t)) is not None:
                return [t, *rest]
        return None

    return walk(0, -1)


def test_a_rare_word_takes_few_lookups(machine):
    """Words that no cache holds make most of the cost: at a place, the tokens of up to HEAD bytes come with one lookup and only lengths that exist beyond are sliced."""
    m, rng = bpe.MergeList(open(bpe.default_path(), encoding="utf-8").read()), random.Random(7)
    syllables = ["en", "lich", "ción", "the", "ré", "sch", "ing", "ofer", "ñó", "bl", "au", "ereé"]
    words = [(" " + "".join(rng.choice(syllables) for _ in range(rng.randrange(2, 6)))).encode() for _ in range(2000)]
    got = [m.encode_bytes(w) for w in words]
    assert got == [plainly(m, w) for w in words]

    class Counted(dict):
        asked = 0

        def get(self, *a):
            Counted.asked += 1
            return dict.get(self, *a)

    m.ids = Counted(m.ids)
    assert [m.encode_bytes(w) for w in words] == got
    assert Counted.asked < 1.5 * sum(map(len, got))


def test_classes_of_the_first_plane_split_alike():
    for text in texts():
        assert bpe.pieces_of(text) == bpe.piece_pattern().findall(text), text[:80]
        assert not text.isascii() or bpe.pattern_of(text) is bpe.ASCII_PATTERN
    assert bpe.pattern_of("ciónmiueue 日本") is bpe.piece_pattern(0xFFFF) is not bpe.piece_pattern()
    assert bpe.pattern_of("é🙂") is bpe.piece_pattern()
