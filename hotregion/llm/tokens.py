"""Token ids of whole texts through the tokenizers library, encoding each distinct piece of text once per worker.

A text is cut only at places where the tokenizer's own pre-tokenisation always cuts, so that the ids of the pieces, joined,
are the ids of the text. Plain texts (ASCII and Latin-1 letters, single blanks) are cut at blanks, line ends and closing
commas and full stops; any other text goes through the tokenizer whole (byte level) or by ASCII-blank words (word level).
A text that holds one of the tokenizer's special tokens goes through the library whole, which gives the special id.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Iterable

import numpy as np

BYTE_BPE, WORD_BPE = "byte_bpe_50k.json", "word_bpe_49k.json"
#: Distinct pieces that a worker keeps (about 100 MB); the others are encoded again in each chunk that has them.
KEPT_PIECES = 500_000
#: Bytes of the pieces kept; beyond it (texts that go whole) all are let go.
KEPT_BYTES = 64 << 20
#: New pieces of letters only go to the tokenizer in rows of so many, with a sign between them that no such piece has.
ROW, SIGNS = 128, "\u00a7\u00b6\u00a4#@"
#: Texts are odd, and not cut at punctuation, if they have other bytes than these, two blanks together, or a comma or full
#: stop that closes anything but a letter or digit. Classes: a letters and digits, p comma and stop, blanks, o others.
USUAL = bytes([10, *range(32, 127), *range(0x80, 0xC0), 0xC3])
CLASS = bytes(97 if c >= 0x80 or chr(c).isalnum() else 112 if c in b",." else 32 if c in b" \n" else 111 for c in range(256))
LETTERS = re.compile(rb"(?:[A-Za-z]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf])+\Z")
SMALL_LETTERS = re.compile(rb"(?:[a-z]|\xc3[\x9f-\xb6\xb8-\xbf])+\Z")
COMMA, STOP, LINE, WHOLE = b"\x02", b"\x03", b"\x05", b"\x06"


def odd(text: bytes) -> bool:
    if text.translate(None, USUAL) or b"\xc3\x97" in text or b"\xc3\xb7" in text:
        return True
    kinds = text.translate(CLASS)
    return b"  " in kinds or b"op " in kinds or b"pp " in kinds or b" p " in kinds


class _Pieces(dict):
    """Numbers of pieces: bytes, or a tuple of a whole text that holds a special token."""

    def __init__(self):
        self.fresh: list[bytes | tuple[bytes]] = []

    def __missing__(self, piece: bytes | tuple[bytes]) -> int:
        n = self[piece] = len(self)
        self.fresh.append(piece)
        return n


class Encoder:
    """ids of runs of texts; instances live as long as a worker."""

    def __init__(self, path: str, kept: int = KEPT_PIECES):
        self.kept = kept
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        # pieces hold no special token, and lower-casing a piece must not make one
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.by_word = os.path.basename(path).startswith("word")
        self.letters = SMALL_LETTERS if self.by_word else LETTERS
        # The same vocabulary and merges for pieces that pre-tokenisation leaves whole and normalisation as they are.
        form = json.loads(self.tokenizer.to_str())
        self.special = [t["content"].encode() for t in form["added_tokens"]]
        cut = {"type": "Split", "pattern": {"String": "\n"}, "behavior": "Removed", "invert": False}
        form |= {"normalizer": None, "pre_tokenizer": {"type": "Sequence", "pretokenizers": [cut, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]}}
        self.whole = Tokenizer.from_str(json.dumps(form))
        signs = [(c, ids[0]) for c in SIGNS if len(ids := self.whole.encode(c, add_special_tokens=False).ids) == 1]
        self.mark, self.sign = signs[0] if signs else ("", None)
        self.clear()

    def clear(self) -> None:
        self.pieces = _Pieces()
        self.held = 0
        self.bounds = np.zeros(1 << 16, np.int64)  # with room; so many as pieces, and one more, are used
        self.flat = np.zeros(1 << 18, np.uint32)

    def append(self, more: np.ndarray, n: np.ndarray) -> None:
        """Store the ids of the newest pieces; buffers double when full."""
        first = len(self.pieces) - len(n)
        used = int(self.bounds[first])
        while used + len(more) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while len(self.pieces) + 1 > len(self.bounds):
            self.bounds = np.concatenate([self.bounds, np.zeros_like(self.bounds)])
        self.flat[used : used + len(more)] = more
        self.bounds[first + 1 : len(self.pieces) + 1] = used + np.cumsum(n)

    def cut_bytes(self, text: bytes) -> list[bytes]:
        """Pieces of a text for the byte-level tokenizer; all but marked ones stand after a blank."""
        if not text:
            return []
        if text[0] in b" \n" or text[-1] in b" \n" or odd(text):
            return [WHOLE + text]
        head, _, tail = text.replace(b"\n", b" " + LINE).replace(b", ", b" " + COMMA + b" ").replace(b". ", b" " + STOP + b" ").partition(b" ")
        return [WHOLE + head, *tail.split(b" ")] if tail else [WHOLE + head]

    @staticmethod
    def piece_text(piece: bytes) -> str:
        mark, rest = piece[:1], piece[1:].decode("utf-8", "replace")
        if mark == WHOLE:
            return rest
        if mark == LINE:
            return "\n" + rest
        if mark in (COMMA, STOP) and not rest:
            return "," if mark == COMMA else "."
        return " " + piece.decode("utf-8", "replace")

    @staticmethod
    def cut_words(text: bytes) -> list[bytes]:
        if odd(text):
            return text.split()
        return text.lower().replace(b", ", b" , ").replace(b". ", b" . ").replace(b".\n", b" . ").split()

    def encode_pieces(self, pieces: list[bytes | tuple[bytes]]) -> tuple[np.ndarray, np.ndarray]:
        """ids of these pieces in one array, and how many each has."""
        plain = [type(p) is bytes and self.sign is not None and self.letters.match(p) is not None for p in pieces]
        quick = [i for i, x in enumerate(plain) if x]
        # whole texts with special tokens last
        slow = sorted((i for i, x in enumerate(plain) if not x), key=lambda i: type(pieces[i]) is tuple)
        before = "" if self.by_word else " "
        between = f"\n{self.mark}\n{before}"
        rows = [before + between.join(pieces[i].decode() for i in quick[a : a + ROW]) + f"\n{self.mark}" for a in range(0, len(quick), ROW)]
        text = [pieces[i].decode("utf-8", "replace") if self.by_word else self.piece_text(pieces[i]) for i in slow if type(pieces[i]) is bytes]
        as_is = [pieces[i][0].decode("utf-8", "replace") for i in slow[len(text) :]]
        got = [*self.whole.encode_batch_fast(rows, add_special_tokens=False), *self.tokenizer.encode_batch_fast(text, add_special_tokens=False), *self.library.encode_batch_fast(as_is, add_special_tokens=False)]
        flat = np.concatenate([np.asarray(e.ids, np.uint32) for e in got])
        cuts = np.flatnonzero(flat == self.sign)[: len(quick)] if quick else np.zeros(0, np.int64)
        n = np.zeros(len(pieces), np.int64)
        start = np.zeros(len(pieces), np.int64)
        start[quick] = np.concatenate([[-1], cuts[:-1]])[: len(quick)] + 1
        n[quick] = cuts - start[quick]
        own = np.array([len(e.ids) for e in got[len(rows) :]], np.int64)
        n[slow] = own
        start[slow] = (len(flat) - own.sum()) + np.cumsum(own) - own
        ends = np.cumsum(n)
        return flat[np.arange(ends[-1]) + np.repeat(start - (ends - n), n)], n

    def encode(self, texts: Iterable[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """All ids in one array, and the bounds of each text's part."""
        own = self.cut_words if self.by_word else self.cut_bytes
        cut = lambda t: [(t,)] if any(x in t for x in self.special) else own(t)
        if len(self.pieces) > 2 * self.kept or self.held > KEPT_BYTES:
            self.clear()
        had = len(self.pieces)
        at = [np.fromiter(map(self.pieces.__getitem__, p), np.int64, len(p)) for p in map(cut, texts)]
        if self.pieces.fresh:
            self.append(*self.encode_pieces(self.pieces.fresh))
        which = np.concatenate(at) if at else np.zeros(0, np.int64)
        n = self.bounds[which + 1] - self.bounds[which]
        ends = np.cumsum(n)
        total = int(ends[-1]) if len(ends) else 0
        ids = self.flat[np.arange(total) + np.repeat(self.bounds[which] - (ends - n), n)]
        per = np.concatenate([[0], np.cumsum([len(x) for x in at])]).astype(np.int64)
        cuts = np.concatenate([[0], ends])[per]
        if had >= self.kept:  # what this chunk added goes again
            for p in self.pieces.fresh:
                del self.pieces[p]
        else:
            self.held += sum(len(p if type(p) is bytes else p[0]) for p in self.pieces.fresh)
        self.pieces.fresh = []
        return ids, cuts


_encoders: dict[str, Encoder] = {}


def encoder(tokenizer: str, kept: int = KEPT_PIECES) -> Encoder:
    """The worker's encoder for a tokenizer file: a path, or a name that _tokenizer_assets knows."""
    if tokenizer not in _encoders:
        path = tokenizer
        if not os.path.isabs(path):
            from hotregion import _tokenizer_assets

            path = _tokenizer_assets.path(tokenizer)
        _encoders.clear()
        _encoders[tokenizer] = Encoder(path, kept)
    return _encoders[tokenizer]
