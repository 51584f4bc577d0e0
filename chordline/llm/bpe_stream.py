"""BPE encoding and decoding as bounded-lookahead streams over a public tokenizer file.

Encoding. Every prefix of a word has one last token: the only token that ends
there, starts at a place whose own last token lies before it, and that no merge
would ever have joined across their common boundary. So one left-to-right pass
over the symbols finds, for every place, the last token and with it the chain
of tokens before it. Any continuation's encoding passes through a place less
than the longest token's length back from the newest symbol: that length less
one is the sufficient lookahead of the merge list. Tokens on which the chains
of all those places agree are stable, leave at once and are forgotten, so
memory does not grow with the text. Words recur, so finished words are kept in
a table of bounded size; ids leave in blocks of bounded size.

Decoding is a state machine fed with ids as they come. For the file's own
decoding it holds whether a token went before; for readable text it keeps at
most the bytes of one unfinished character.

Defined results: null is the empty text; an empty text has no ids and decodes
to the empty text; repeated rows give one result row each.
"""

from __future__ import annotations

import codecs
import hashlib
import json
import re
import struct
import unicodedata
from collections.abc import Iterable, Iterator
from functools import cache, cached_property
from itertools import batched

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Runs kept with their ids, in each of two generations.
KEPT_WORDS = 1 << 18
#: Ids of a long word that leave at once.
BLOCK = 4096
END = "</w>"
NEVER = 1 << 60
WHITE = regex.compile(r"\p{White_Space}+")
CONTROL = re.compile("[\x1c-\x1f]")
#: Letters of a text taken at a time.
SEGMENT = 1 << 16

# The library counts letters by an older character table than the regex module, which takes these for letters or numbers already;
# its lower case is by a newer one than Python's: single letters, and ranges that move by a distance.
LATER = (
    "558-558 58B-58C 88F-88F C5C-C5C CDC-CDC 208F-208F 209D-209F A7CE-A7CF A7D2-A7D2 A7D4-A7D4 A7DD-A7DD A7E2-A7E2 A7F1-A7F1 AB6C-AB6D 107BB-107BF 10940-10959 "
    "10EC5-10EC7 10ED9-10EEE 11B0A-11B0A 11DB0-11DDB 11DE0-11DE9 11DF1-11DF1 1246F-1246F 12475-1247F 12550-12686 16EA0-16EB8 16EBB-16ED3 16FF2-16FF6 187F8-187FF "
    "18CD6-18CDA 18D09-18D20 18D80-18DF2 18E00-19191 191A0-191D2 1B123-1B128 1B168-1B168 1D6A6-1D6A6 1DF1F-1DF24 1DF2B-1DF81 1DF90-1DF96 1DFCD-1DFFF 1E6C0-1E6DE "
    "1E6E0-1E6E2 1E6E4-1E6E5 1E6E7-1E6ED 1E6F0-1E6F4 1E6FE-1E6FF 2B73A-2B73F 2B81E-2B81E 2CEA2-2CEAD 323B0-33479 3D000-3FC3F"
)
LOWER_PAIRS = "1C89-1C8A A7CB-264 A7CC-A7CD A7CE-A7CF A7D2-A7D3 A7D4-A7D5 A7DA-A7DB A7DC-19B"
LOWER_RANGES = "10D50-10D65-20 16EA0-16EB8-1B"


def _hex(text: str) -> list[list[int]]:
    return [[int(x, 16) for x in part.split("-")] for part in text.split()]


_NO_LETTER = re.compile("[" + "".join(f"{chr(a)}-{chr(b)}" for a, b in _hex(LATER)) + "]")
_LOWER = dict(_hex(LOWER_PAIRS)) | {c: c + d for a, b, d in _hex(LOWER_RANGES) for c in range(a, b + 1)}
_LOWER[ord("Σ")] = ord("σ")  # lower case goes letter by letter, without word context
_NEW_CASE = re.compile("[" + "".join(map(chr, _LOWER)) + "]")


@cache
def byte_letters() -> dict[int, str]:
    """Byte -> printable letter that stands for it in vocabulary files of byte-level BPE."""
    plain = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {b: chr(b) for b in plain}
    return out | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in out)}


class WordBpe:
    """The word-end BPE of a tokenizers JSON file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.ids: dict[str, int] = model["vocab"]
        self.tokens = {i: t for t, i in self.ids.items()}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens.update({i: t for t, i in self.special.items()})
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.ranks = {m: r for r, m in enumerate(merges)}
        born = {a + b: r for (a, b), r in self.ranks.items()}
        if len(born) != len(merges) or any(max(born.get(a, -1), born.get(b, -1)) >= r for (a, b), r in self.ranks.items()):
            raise ValueError("merges must build every token once, parts before wholes")
        self.parts = {a + b: (a, b) for a, b in merges}
        self.born = born
        self.width = max((len(t) - (len(END) if t.endswith(END) else 0)) for t in born) if born else 1
        #: Symbols after which a token can no longer change.
        self.lookahead = self.width - 1
        letters = byte_letters()
        self.letter = [letters[b] for b in range(256)]
        self.byte_of = {c: b for b, c in letters.items()}
        self.split = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"].replace(r"\s", r"\p{White_Space}"))
        self.cut = regex.compile("(" + "|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        # every ending of a token -> whether it is a token itself
        self.tails = dict.fromkeys((t[k:] for t in self.ids for k in range(len(t) - len(END) if t.endswith(END) else len(t))), False)
        self.tails.update(dict.fromkeys(self.ids, True))
        self._apart: dict[tuple[str, str], bool] = {}
        self._pieces: dict[str, bytes] = {}
        self._old_pieces: dict[str, bytes] = {}
        self._young: dict[str, bytes] = {}
        self._older: dict[str, bytes] = {}

    # -- which tokens may stand side by side

    def _edge(self, token: str, side: int) -> list[tuple[str, int]]:
        """Tokens that lay at one end while token was built, each with the rank of the merge that took it in."""
        out, until = [], NEVER
        while True:
            out.append((token, until))
            if token not in self.parts:
                return out
            until = self.born[token]
            token = self.parts[token][side]

    def apart(self, left: str, right: str) -> bool:
        """True if no merge ever joined left and right across their boundary."""
        known = self._apart.get((left, right))
        if known is None:
            ranks = self.ranks
            known = True
            for a, a_until in self._edge(left, 1):
                for b, b_until in self._edge(right, 0):
                    # equal ranks: the leftmost place merges first
                    if (r := ranks.get((a, b))) is not None and r < a_until and r <= b_until:
                        known = False
            if len(self._apart) >= KEPT_WORDS:
                self._apart.clear()
            self._apart[left, right] = known
        return known

    def stream(self, symbols: Iterable[str]) -> Iterator[str]:
        """Tokens of one word, given as single-byte letters of which the last carries the word end."""
        tails, apart, known = self.tails.get, self.apart, self._apart.get
        held: list[str] = []
        last: list[str | None] = [None]
        sizes: list[int] = [0]
        first = True
        room = 4 * self.width + 16
        for s in symbols:
            held.append(s)
            i, token = len(held), ""
            for k in range(1, i + 1):
                token = held[i - k] + token
                whole = tails(token)
                if whole:
                    # the only token that ends here: it starts the word, or no merge joins it to the chain before it
                    if first and i == k:
                        break
                    fits = known((last[i - k], token))
                    if fits or (fits is None and apart(last[i - k], token)):
                        break
                elif whole is None:
                    raise ValueError("no token ends here: the file lacks a single-byte token")
            last.append(token)
            sizes.append(k)
            if i >= room:
                out, keep = self._stable(last, sizes)
                if out:
                    yield from out
                    held, last, sizes, first = held[keep:], last[keep:], [0, *sizes[keep + 1 :]], False
                else:
                    room *= 2
        yield from self._chain(last, sizes, len(held))

    @staticmethod
    def _chain(last, sizes, i) -> list[str]:
        out = []
        while i > 0:
            out.append(last[i])
            i -= sizes[i]
        return out[::-1]

    def _stable(self, last, sizes) -> tuple[list[str], int]:
        """Tokens on which the chains of all places within the lookahead agree, and the place they reach."""
        n = len(last) - 1
        meet = None
        for i in range(max(0, n - self.lookahead), n + 1):
            places = set()
            while i > 0:
                places.add(i)
                i -= sizes[i]
            meet = places if meet is None else meet & places
        at = max(meet, default=0)
        return (self._chain(last, sizes, at), at) if at else ([], 0)

    # -- texts

    def normalise(self, text: str) -> str:
        if not text.isascii():
            if not unicodedata.is_normalized("NFC", text):
                text = unicodedata.normalize("NFC", text)
            if _NEW_CASE.search(text):
                text = text.translate(_LOWER)
        return text.lower()

    def split_words(self, text: str) -> Iterator[str]:
        """Pieces of normalised text that are encoded apart."""
        if text.isascii() or not _NO_LETTER.search(text):
            yield from self.split.findall(text)
            return
        # a bullet is neither letter nor number either
        for m in self.split.finditer(_NO_LETTER.sub("\u2022", text)):
            yield text[m.start() : m.end()]

    def word(self, piece: str) -> Iterator[bytes]:
        """Ids of one piece of normalised text, little-endian 32 bit, in blocks."""
        letter, ids = self.letter, self.ids
        letters = [letter[b] for b in piece.encode("utf-8")]
        letters[-1] += END
        for some in batched(self.stream(letters), BLOCK):
            yield struct.pack(f"<{len(some)}I", *[ids[t] for t in some])

    def short_word(self, piece: str) -> bytes:
        """Ids of one short piece, kept."""
        out = self._pieces.get(piece) or self._old_pieces.get(piece)
        if out is None:
            out = b"".join(self.word(piece))
            if len(self._pieces) >= KEPT_WORDS:
                self._old_pieces, self._pieces = self._pieces, {}
            self._pieces[piece] = out
        return out

    def run(self, text: str) -> Iterator[bytes]:
        """The same for a run of raw text without white space and special tokens; short runs are kept."""
        kept = len(text) <= 64
        out = self._older.get(text) if kept else None
        if out is None:
            pieces = self.split_words(self.normalise(text))
            if not kept:
                for piece in pieces:
                    yield from self.word(piece)
                return
            out = b"".join(map(self.short_word, pieces))
        # two generations: when the young one is full it becomes the old one
        if len(self._young) >= KEPT_WORDS:
            self._older, self._young = self._young, {}
        self._young[text] = out
        yield out

    def segments(self, text: str) -> Iterator[tuple[bool, str]]:
        """Parts of a text, each with whether it is a special token; others are cut at spaces into about SEGMENT letters."""
        for part in self.cut.split(text) if self.cut and "<|" in text else (text,):
            if part in self.special:
                yield True, part
                continue
            at = 0
            while at < len(part):
                end = part.find(" ", at + SEGMENT)
                end = len(part) if end < 0 else end
                yield False, part[at:end] if at or end < len(part) else part
                at = end

    def blocks(self, text: str) -> Iterator[bytes]:
        """Ids of a whole text as they become stable, little-endian 32 bit, in blocks of bounded size."""
        for special, part in self.segments(text):
            if special:
                yield struct.pack("<I", self.special[part])
                continue
            # str.split also parts at four control characters that are no white space here
            words = part.split() if not CONTROL.search(part) else WHITE.sub(" ", part).split(" ")
            known, out = self._young.get, []
            for w in words:
                ids = known(w)
                if ids is not None:
                    out.append(ids)
                elif len(w) <= 64:
                    out += self.run(w)
                else:
                    yield b"".join(out)
                    out = []
                    yield from self.run(w)
            yield b"".join(out)

    def encode(self, text: str) -> list[int]:
        raw = b"".join(self.blocks(text))
        return list(struct.unpack(f"<{len(raw) // 4}I", raw))

    @cached_property
    def spelt(self) -> tuple[np.ndarray, np.ndarray]:
        """(bytes of all tokens, each behind a space; bounds by id)."""
        texts = [(" " + self.tokens.get(i, "")).encode("utf-8") for i in range(max(self.tokens) + 1)]
        return np.frombuffer(b"".join(texts), dtype=np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])])


class Decoder:
    """Bytes of the text that ids decode to, as they come; a file without a decoder joins its tokens by spaces."""

    def __init__(self, bpe: WordBpe):
        (self.spelt, self.bounds), self.begun = bpe.spelt, False

    def feed(self, ids: np.ndarray) -> bytes:
        """ids: 32-bit numbers that follow those fed before."""
        if not len(ids):
            return b""
        first = self.bounds[ids]
        size = self.bounds[ids + np.uint32(1)] - first
        ends = np.cumsum(size)
        out = self.spelt[np.arange(ends[-1]) + np.repeat(first - ends + size, size)].tobytes()
        out, self.begun = out if self.begun else out[1:], True
        return out


class ReadableDecoder:
    """Readable text, as ids come; bytes of an unfinished character wait for the next token."""

    def __init__(self, bpe: WordBpe):
        self.bpe, self.utf8, self.gap = bpe, codecs.getincrementaldecoder("utf-8")("replace"), False

    def feed(self, ids: Iterable[int]) -> str:
        bpe, out = self.bpe, []
        for i in ids:
            token = bpe.tokens[i]
            if token in bpe.special:
                out.append(self.utf8.decode(b"", True) + token)
                continue
            ends = token.endswith(END)
            raw = bytes(bpe.byte_of[c] for c in (token[: -len(END)] if ends else token))
            out.append((" " if self.gap else "") + self.utf8.decode(raw, ends))
            self.gap = ends
        return "".join(out)


@cache
def load(path: str) -> WordBpe:
    return WordBpe(path)


def encode_texts(docs: DataFrame, path: str, column: str = "text") -> DataFrame:
    """docs (doc_id, text) -> doc_id, ids array<int>."""

    def run(batches):
        bpe = load(path)
        for batch in batches:
            ids = [bpe.encode(t or "") for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), column).mapInArrow(run, "doc_id long, ids array<int>")


def decode_ids(encoded: DataFrame, path: str, readable: bool = True) -> DataFrame:
    """encoded (doc_id, ids) -> doc_id, text; readable text by the state machine, else tokens joined by spaces."""

    def run(batches):
        bpe = load(path)
        for batch in batches:
            every = ([] if x is None else x for x in batch.column(1).to_pylist())
            texts = [ReadableDecoder(bpe).feed(i) if readable else Decoder(bpe).feed(np.array(i, dtype=np.uint32)).decode("utf-8") for i in every]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip_digests(docs: DataFrame, path: str) -> DataFrame:
    """docs (doc_id, text) -> doc_id, n_tokens, ids_sha256, decoded_sha256."""

    def run(batches):
        bpe = load(path)
        for batch in batches:
            n, one, two = [], [], []
            for value in batch.column("text"):
                count, ids_sum, text_sum, decoder = 0, hashlib.sha256(), hashlib.sha256(), Decoder(bpe)
                for block in bpe.blocks(value.as_py() or ""):
                    count += len(block) // 4
                    ids_sum.update(block)
                    text_sum.update(decoder.feed(np.frombuffer(block, dtype="<u4")))
                n.append(count)
                one.append(ids_sum.hexdigest())
                two.append(text_sum.hexdigest())
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(one, pa.string()), pa.array(two, pa.string())],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    )
