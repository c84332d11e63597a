"""Byte-level BPE as a bounded-lookahead streaming transducer, and decoding as an incremental state machine.

A sequence of tokens is the BPE encoding of its bytes exactly when every token encodes itself and no neighbours
would merge across their seam.  So the encoder walks greedily with the longest token whose seam with the token
before holds, and steps back where none does.  How far to the right of a token the merge list can look is
computed from the list (``lookahead``): once so many bytes have been read beyond a token, it is stable and is
emitted.  Pieces longer than a window pass through in windows, so memory is bounded by window and lookahead
whatever the text's length.

Decoding joins the bytes of tokens and turns them into text with an incremental UTF-8 machine, block by block.

Defined results: a null text is empty and has no tokens; a special token's string in a text becomes its id, as
the library does by default; rows, repeated or not, are handled each on its own; an empty table gives an empty
result; other columns are kept, and columns named n_tokens and ids (or like the decoded text) are replaced.
"""

from __future__ import annotations

import codecs
import hashlib
import json
import re
import sys
import unicodedata
from array import array
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import BinaryType, LongType, StringType, StructField

from cellgraph.llm.arrow import with_made

#: Words (of at most so many characters) kept with their tokens in each of two generations; older ones are forgotten.
CACHE_WORDS = 150_000
CACHE_CHARS = 32
#: Pairs of tokens kept with whether their seam holds.
SEAMS = 200_000
#: Bytes by which the tokens that may begin at a place are looked up, and how many such beginnings are kept.
HEAD = 4
HEADS = 50_000
#: Characters of a text that go through the transducer at a time.
CHUNK = 1 << 15
#: Bytes of a piece that are encoded in one go, besides the lookahead.
WINDOW = 4096
NEVER = 1 << 60


def byte_alphabet() -> dict[str, int]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [b for b in range(256) if chr(b).isprintable() and b not in (0x20, 0xA0, 0xAD)]
    odd = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(odd)}


#: Fixed value: the characters with the property White_Space.
WHITE = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"


@lru_cache(1)
def classes() -> tuple[str, str]:
    """Letters and numbers by Unicode category, as the insides of bracket expressions."""
    ranges: dict[str, list[list[int]]] = {"L": [], "N": []}
    for c in range(sys.maxunicode + 1):
        if (r := ranges.get(unicodedata.category(chr(c))[0])) is not None:
            if r and r[-1][1] == c - 1:
                r[-1][1] = c
            else:
                r.append([c, c])
    return tuple("".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in ranges[k]) for k in "LN")


@lru_cache(2)
def piece_pattern(most: int = sys.maxunicode) -> re.Pattern:
    """The splitting rule of byte-level BPE, for texts of characters up to ``most``: without ranges beyond the first plane a class is looked up in one table."""
    letters, numbers = (k if most == sys.maxunicode else re.sub(r"\\U(\w{8})-\\U(\w{8})", lambda r: r[0] if int(r[2], 16) <= most else "", k) for k in classes())
    return re.compile(f"'(?:[stmd]|re|ve|ll)| ?[{letters}]+| ?[{numbers}]+| ?[^{WHITE}{letters}{numbers}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+")


#: The same rule where a text is all ASCII, with short classes.
ASCII_PATTERN = re.compile(r"'(?:[stmd]|re|ve|ll)| ?[A-Za-z]+| ?[0-9]+| ?[^\t-\r A-Za-z0-9]+|[\t-\r ]+(?![^\t-\r ])|[\t-\r ]+")


def pattern_of(text: str) -> re.Pattern:
    """The splitting rule with classes as short as the text allows."""
    if text.isascii():
        return ASCII_PATTERN
    return piece_pattern(0xFFFF if len(text.encode("utf-16-le", "surrogatepass")) == 2 * len(text) else sys.maxunicode)


def pieces_of(text: str) -> list[str]:
    return pattern_of(text).findall(text)


@lru_cache(1)
def run_patterns() -> list[re.Pattern]:
    """Classes whose runs make one piece; white space comes first."""
    letters, numbers = classes()
    return [re.compile(f"[{k}]+") for k in (WHITE, letters, numbers, f"^{WHITE}{letters}{numbers}")]


class MergeList:
    """Vocabulary and merges of a tokenizer file, with the tests that the transducer needs."""

    def __init__(self, file_text: str):
        spec = json.loads(file_text)
        model, alphabet = spec["model"], byte_alphabet()
        raw = lambda s: bytes(map(alphabet.__getitem__, s))
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        vocab = {s: i for s, i in model["vocab"].items() if s not in self.special}
        self.ids = {raw(s): i for s, i in vocab.items()}
        self.bytes = {i: b for b, i in self.ids.items()} | {i: s.encode() for s, i in self.special.items()}
        self.rank: dict[tuple[int, int], int] = {}
        self.parts: dict[int, tuple[int, int, int]] = {}
        for r, pair in enumerate(model["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            x, y, z = vocab[a], vocab[b], vocab[a + b]
            self.rank[x, y] = r
            if z in self.parts:
                raise ValueError(f"two merges make the token {a + b}; trained merge lists have one for each")
            self.parts[z] = (x, y, r)
        #: Lengths of the tokens that go on beyond these HEAD bytes, longest first.
        self.longer: dict[bytes, set | tuple] = {}
        for token in self.ids:
            if len(token) > HEAD:
                self.longer.setdefault(token[:HEAD], set()).add(len(token))
        self.longer = {head: tuple(sorted(sizes, reverse=True)) for head, sizes in self.longer.items()}
        self._heads: dict[bytes, tuple] = {}
        self.lookahead = self._lookahead()
        self._right: dict[int, list[tuple[int, int]]] = {}
        self._left: dict[int, list[tuple[int, int]]] = {}
        self._seams: dict[int, bool] = {}
        self._sound: dict[int, bool] = {}

    def _lookahead(self) -> int:
        """Bytes beyond a token's end on which that token can depend.

        A merge (x, y) is prevented only by an earlier merge that takes y, or a part on y's right edge, together
        with what follows; that merge again only by an earlier one.  Going through the merges by rank, ``reach``
        holds for each left token how far beyond it the merges so far depend, ``extent`` how far a token depends
        from its own start.
        """
        size = {i: len(b) for i, b in self.bytes.items()}
        reach: dict[int, int] = {}
        extent: dict[int, int] = {}
        for (x, y), _ in sorted(self.rank.items(), key=lambda e: e[1]):
            beyond = max(extent.get(y, size[y]), size[y] + reach.get(y, 0))
            z = self.ids[self.bytes[x] + self.bytes[y]]
            extent[z] = max(extent.get(z, 0), extent.get(x, size[x]), size[x] + beyond)
            reach[x] = max(reach.get(x, 0), beyond)
        return max([1, *reach.values(), *(n - size[t] for t, n in extent.items())])

    def _spine(self, t: int, side: int, known: dict[int, list[tuple[int, int]]]) -> list[tuple[int, int]]:
        """Tokens on one edge of ``t`` with the rank of the merge that takes each of them up."""
        if t not in known:
            out, until = [(t, NEVER)], t
            while until in self.parts:
                p = self.parts[until]
                out.append((p[side], p[2]))
                until = p[side]
            known[t] = out
        return known[t]

    def seam_holds(self, a: int, b: int) -> bool:
        """``b`` encodes itself and no merge crosses its seam with ``a`` (equal merges: the left one goes first); -1 for ``a`` is the start of a piece."""
        key = a << 32 | b
        if (known := self._seams.get(key)) is None:
            if len(self._seams) > SEAMS:
                self._seams.clear()
            known = self.encodes_itself(b) and (a < 0 or not self._crossed(a, b))
            self._seams[key] = known
        return known

    def _crossed(self, a: int, b: int) -> bool:
        rank, left = self.rank, self._spine(b, 0, self._left)
        for u, u_until in self._spine(a, 1, self._right):
            for v, v_until in left:
                r = rank.get((u, v))
                if r is not None and r < u_until and r <= v_until:
                    return True
        return False

    def encodes_itself(self, t: int) -> bool:
        if (known := self._sound.get(t)) is None:
            if t not in self.parts:
                known = len(self.bytes[t]) == 1
            else:
                x, y, own = self.parts[t]
                known = self.encodes_itself(x) and self.encodes_itself(y) and not any(
                    (r := self.rank.get((u, v), NEVER)) < own and r < u_until and r <= v_until
                    for u, u_until in self._spine(x, 1, self._right) for v, v_until in self._spine(y, 0, self._left)
                )
            self._sound[t] = known
        return known

    def _tokens_at(self, head: bytes) -> tuple[tuple[int, ...], tuple[tuple[int, int], ...]]:
        """What may begin with ``head`` (HEAD bytes, fewer at the end of a piece), longest first: lengths beyond it, and lengths and ids of tokens inside it."""
        if len(self._heads) > HEADS:
            self._heads.clear()
        inside = tuple((n, self.ids[head[:n]]) for n in range(len(head), 0, -1) if head[:n] in self.ids)
        self._heads[head] = out = self.longer.get(head, ()), inside
        return out

    def encode_bytes(self, piece: bytes) -> list[int]:
        """Tokens of one piece: greedy by length, stepping back where no token fits."""
        ids, seams, heads, end = self.ids, self._seams, self._heads, len(piece)
        if (whole := ids.get(piece)) is not None and self.encodes_itself(whole):
            return [whole]
        out: list[int] = []
        dead: set[int] = set()
        pos, last, below = 0, -1, NEVER  # only tokens of fewer than ``below`` bytes are left to try here
        while pos < end:
            head = piece[pos : pos + HEAD]
            longer, inside = heads.get(head) or self._tokens_at(head)
            for size in longer:
                to = pos + size
                if to <= end and size < below and (t := ids.get(piece[pos:to])) is not None:
                    if (fits := seams.get(last << 32 | t)) is None:
                        fits = self.seam_holds(last, t)
                    if fits and to not in dead:
                        break
            else:
                for size, t in inside:
                    if size < below:
                        if (fits := seams.get(last << 32 | t)) is None:
                            fits = self.seam_holds(last, t)
                        if fits and pos + size not in dead:
                            break
                else:
                    if not out:
                        raise ValueError("bytes that the vocabulary cannot encode")
                    dead.add(pos)
                    below = len(self.bytes[out.pop()])
                    pos -= below
                    last = out[-1] if out else -1
                    continue
            out.append(t)
            pos, last, below = pos + size, t, NEVER
        return out

    def encode_piece(self, piece: bytes) -> list[int]:
        """As ``encode_bytes``; long pieces in windows, from which only stable tokens are emitted."""
        if len(piece) <= WINDOW + self.lookahead:
            return self.encode_bytes(piece)
        out: list[int] = []
        at = 0
        while at < len(piece):
            part = piece[at : at + WINDOW + self.lookahead]
            limit = len(part) if at + len(part) == len(piece) else len(part) - self.lookahead
            done = 0
            for t in self.encode_bytes(part):
                if done + len(self.bytes[t]) > limit:
                    break
                out.append(t)
                done += len(self.bytes[t])
            at += done
        return out


class _Words(dict):
    """Packed tokens of words by word, two generations, each of bounded size."""

    def __init__(self, merges: MergeList):
        super().__init__()
        self.merges, self.old = merges, {}

    def __missing__(self, word: str) -> bytes:
        got = self.old.get(word)
        if got is None:
            got = pack(self.merges.encode_piece(word.encode()))
        if len(word) <= CACHE_CHARS:
            if len(self) >= CACHE_WORDS:
                self.old = dict(self)
                self.clear()
            self[word] = got
        return got


def pack(ids: Iterable[int]) -> bytes:
    """Ids as little-endian unsigned 32-bit integers."""
    out = array("I", ids)
    if sys.byteorder != "little":
        out.byteswap()
    return out.tobytes()


def parts(data: bytes, size: int = 1 << 14) -> Iterator[bytes]:
    return (data[i : i + size] for i in range(0, len(data), size))


def unpack(data: bytes) -> array:
    ids = array("I")
    ids.frombytes(data)
    if sys.byteorder != "little":
        ids.byteswap()
    return ids


class Transducer:
    """Encoder and decoder of one tokenizer file."""

    def __init__(self, file_text: str):
        self.merges = MergeList(file_text)
        self.words = _Words(self.merges)
        special = sorted(self.merges.special, key=len, reverse=True)
        self.specials = re.compile("|".join(map(re.escape, special))) if special else None
        #: Bytes by id, as a list where the ids have no gaps.
        self.table = self.merges.bytes
        if set(self.table) == set(range(len(self.table))):
            self.table = [self.table[i] for i in range(len(self.table))]

    def encode(self, text: str) -> array:
        """Ids of a whole text."""
        return unpack(self.encode_packed(text))

    def encode_packed(self, text: str) -> bytes:
        """Ids of a whole text, packed."""
        known, find = self.words.__getitem__, pieces_of
        if not self.specials or not any(x in text for x in self.merges.special):
            return b"".join(map(known, find(text)))
        out, at = [], 0
        for m in self.specials.finditer(text):
            out += [*map(known, find(text[at : m.start()])), pack([self.merges.special[m[0]]])]
            at = m.end()
        return b"".join([*out, *map(known, find(text[at:]))])

    def encode_stream(self, chunks: Iterable[str]) -> Iterator[bytes]:
        """Packed ids of a text that comes in chunks; what is kept is bounded by a chunk, the window and the lookahead.

        Pieces are emitted once the text goes on beyond them by more characters than contractions, the rule for
        trailing space or the start of a special token can need.  A run longer than the window is encoded in
        part: its tokens beyond the lookahead are stable.
        """
        hold = max([3, *map(len, self.merges.special)])
        buffer, tail, run = "", b"", None
        for chunk in chain(chunks, [None]):
            final = chunk is None
            buffer += chunk or ""
            while buffer or (run is not None and final):
                s = self.specials.search(buffer) if self.specials else None
                limit, closed = (s.start(), True) if s else (len(buffer), final)
                firm = limit if closed else max(0, limit - hold)
                if run is not None:
                    stop = m.end() if (m := run.match(buffer, 0, limit)) else 0
                    at_end = closed and stop == limit
                    take = stop if at_end else max(0, min(stop, firm) - (run is run_patterns()[0]))
                    tail, buffer = tail + buffer[:take].encode(), buffer[take:]
                    tokens, tail = self._part(tail, ended := at_end or stop < firm)
                    yield pack(tokens)
                    if not ended:
                        break
                    run = None
                elif closed:
                    end = s.end() if s else limit
                    yield self.encode_packed(buffer[:end])
                    buffer = buffer[end:]
                else:
                    words, done, last = [], 0, None
                    for m in pattern_of(buffer).finditer(buffer):
                        if m.end() > firm:
                            last = m
                            break
                        words.append(m[0])
                        done = m.end()
                    if words:
                        yield b"".join(map(self.words.__getitem__, words))
                    if last is not None and last.end() - done > WINDOW:
                        run = next(p for p in run_patterns() if p.match(last[0], 1))
                        take = min(last.end(), firm) - 1
                        tail, done = buffer[done:take].encode(), take
                    buffer = buffer[done:]
                    if run is None:
                        break

    def encode_text(self, text: str) -> Iterator[bytes]:
        """Packed ids of a text, chunk by chunk."""
        if len(text) <= CHUNK:
            return iter((self.encode_packed(text),))
        return self.encode_stream(text[i : i + CHUNK] for i in range(0, len(text), CHUNK))

    def _part(self, piece: bytes, ended: bool) -> tuple[list[int], bytes]:
        tokens = self.merges.encode_piece(piece)
        if ended:
            return tokens, b""
        kept, done, limit = [], 0, len(piece) - self.merges.lookahead
        for t in tokens:
            if done + len(self.merges.bytes[t]) > limit:
                break
            kept.append(t)
            done += len(self.merges.bytes[t])
        return kept, piece[done:]

    def decode_stream(self, packed: Iterable[bytes]) -> Iterator[str]:
        """Text of packed ids, piece by piece; bytes that are no UTF-8 become replacement characters."""
        machine, table = codecs.getincrementaldecoder("utf-8")("replace"), self.table
        for part in packed:
            yield machine.decode(b"".join(map(table.__getitem__, unpack(part))))
        yield machine.decode(b"", True)


@lru_cache(2)
def transducer(file_text: str) -> Transducer:
    return Transducer(file_text)


def default_path() -> str:
    from cellgraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _made(df: DataFrame, column: str, path: str | None, fields: list[StructField], work, keep: list[str] | None = None) -> DataFrame:
    """Columns that ``work(transducer, values)`` makes.  The file is read on the driver and broadcast: its size is that of one vocabulary."""
    with open(path or default_path(), encoding="utf-8") as f:
        shared = df.sparkSession.sparkContext.broadcast(f.read())

    def setup():
        t = transducer(shared.value)
        return lambda values: work(t, values)

    return with_made(df, column, fields, setup, keep)


def encode_texts(df: DataFrame, text_col: str = "text", path: str | None = None) -> DataFrame:
    """``df`` with n_tokens and ids (little-endian unsigned 32-bit integers); columns of these names are replaced."""
    import pyarrow as pa

    def work(t: Transducer, texts: list) -> list:
        ids = [b"".join(t.encode_text(x or "")) for x in texts]
        return [pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(ids, pa.binary())]

    return _made(df, text_col, path, [StructField("n_tokens", LongType()), StructField("ids", BinaryType())], work)


def decode_ids(df: DataFrame, ids_col: str = "ids", text_col: str = "text", path: str | None = None) -> DataFrame:
    """``df`` with the text of its ids (a column of its name is replaced); null ids give an empty text."""
    import pyarrow as pa

    def work(t: Transducer, ids: list) -> list:
        return [pa.array(["".join(t.decode_stream(parts(x or b""))) for x in ids], pa.string())]

    return _made(df, ids_col, path, [StructField(text_col, StringType())], work)


def round_trip(df: DataFrame, key: str, text_col: str = "text", path: str | None = None) -> DataFrame:
    """Key, n_tokens and digests of ids and of the decoded text; ids go from the encoder through the decoder chunk by chunk, so no list of them is held."""
    import pyarrow as pa

    def work(t: Transducer, texts: list) -> list:
        n, coded, decoded = [], [], []
        for x in texts:
            ids, whole, size = hashlib.sha256(), hashlib.sha256(), 0

            def seen(chunks, ids=ids):
                nonlocal size
                for packed in chunks:
                    size += len(packed) // 4
                    ids.update(packed)
                    yield packed

            for piece in t.decode_stream(seen(t.encode_text(x or ""))):
                whole.update(piece.encode())
            n.append(size)
            coded.append(ids.hexdigest())
            decoded.append(whole.hexdigest())
        return [pa.array(n, pa.int64()), pa.array(coded, pa.string()), pa.array(decoded, pa.string())]

    fields = [StructField("n_tokens", LongType()), StructField("ids_sha256", StringType()), StructField("decoded_sha256", StringType())]
    return _made(df, text_col, path, fields, work, [key])


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"), "doc_id")
