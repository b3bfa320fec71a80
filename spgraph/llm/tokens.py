"""Token counts and ids of whole texts, by the way a vocabulary's pre-tokenizer cuts them.

Both classes live inside one Python worker, are built there on first use and
give exactly what the library gives for the whole text.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
from tokenizers import Tokenizer

from spgraph.llm.common import Memo

#: Characters that Python's ``str`` methods take for white space and the tokenizers' patterns do not.
NOT_SPACE = re.compile("[\x1c-\x1f]")
#: Letters for which the short way below is proven; texts of these, ASCII digits, signs and white space are simple.
LETTERS = "A-Za-zÀ-ÖØ-öø-ÿ"
LOWER = "a-zß-öø-ÿ"
NOT_SIMPLE = re.compile(rf"[^ \t\n\x0b\x0c\r!-~{LETTERS}]")
#: The pre-tokenizers' patterns, narrowed to simple texts; the commonest alternatives first, as they exclude each other.
BYTE_PIECES = re.compile(rf" ?[{LETTERS}]+| ?[0-9]+|'(?:s|t|re|ve|m|ll|d)| ?[^\s0-9{LETTERS}]+|\s+(?!\S)|\s+")
WORD_PIECES = re.compile(rf"[{LOWER}]+|[0-9]|'(?:s|t|re|ve|m|ll|d)|[^\s0-9{LOWER}]+")


def load(path: str) -> Tokenizer:
    return Tokenizer.from_file(path)


def byte_signs() -> dict[int, str]:
    """Byte to the character that stands for it in a byte-level vocabulary: printable ones stand for themselves."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}


SIGNS = byte_signs()


def spelled(piece: str) -> str:
    """A pre-token as a byte-level vocabulary spells it."""
    return piece.encode().decode("latin-1").translate(SIGNS)


def whole_tokens(tok: Tokenizer) -> frozenset[str]:
    """The vocabulary strings proven to encode alone as one token.

    A string in the vocabulary is not enough: merging may stop elsewhere.  Each
    one is therefore run through the merge table itself, once.
    """
    merge = tok.model.tokenize
    return frozenset(s for s in tok.get_vocab(with_added_tokens=False) if len(merge(s)) == 1)


class PieceCounter:
    """Counts tokens of a byte-level vocabulary: one for each pre-token that is a whole token, merges for the rest.

    Simple texts are cut by a narrowed pattern, others by the library's own
    pre-tokenizer; what a pre-token counts is remembered.
    """

    def __init__(self, path: str):
        self.tok = load(path)
        self.merge = self.tok.model.tokenize
        self.whole = whole_tokens(self.tok)
        special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        self.at_special = re.compile("|".join(map(re.escape, special))) if special else None
        self.pieces, self.spelled = Memo(lambda piece: self.tokens(spelled(piece))), Memo(self.tokens)

    def tokens(self, shown: str) -> int:
        """Tokens of a pre-token as the vocabulary spells it."""
        return 1 if shown in self.whole else len(self.merge(shown))

    def plain(self, text: str) -> int:
        """Tokens of a text without special strings."""
        if NOT_SIMPLE.search(text):
            return sum(self.spelled[shown] for shown, _ in self.tok.pre_tokenizer.pre_tokenize_str(text))
        return sum(map(self.pieces.__getitem__, BYTE_PIECES.findall(text)))

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        if self.at_special is None or "<|" not in text:
            return self.plain(text)
        parts = self.at_special.split(text)
        return len(parts) - 1 + sum(map(self.plain, parts))


class WordEncoder:
    """Ids of a vocabulary whose pre-tokens never hold white space.

    Simple texts are cut into pre-tokens by a narrowed pattern, and the ids of a
    pre-token are remembered.  Of other texts each run of non-space is encoded by
    the library and remembered: the normaliser maps white space to white space and
    nothing composes with it, so a text's ids are those of its runs.
    """

    def __init__(self, path: str, end_id: int = 1):
        self.tok = load(path)
        self.merge = self.tok.model.tokenize
        self.end = np.array([end_id], "<u4").tobytes()
        self.names = [k.to_bytes(4, "little") for k in range(self.tok.get_vocab_size())]
        self.pieces, self.runs = Memo(self.piece), Memo(self.run, 50_000)

    def piece(self, piece: str) -> bytes:
        """Ids of a pre-token in lower case."""
        names = self.names
        return b"".join([names[t.id] for t in self.merge(piece if piece.isascii() else spelled(piece))])

    def run(self, text: str) -> bytes:
        if "<|" not in text and not NOT_SIMPLE.search(text):
            return b"".join(map(self.pieces.__getitem__, WORD_PIECES.findall(text.lower())))
        return self.whole(text)

    def whole(self, text: str) -> bytes:
        return np.array(self.tok.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def ids(self, text: str | None) -> bytes:
        """Little-endian unsigned 32-bit ids of the text, and the end id."""
        if not text:
            return self.end
        if "<|" not in text and not NOT_SIMPLE.search(text):
            return b"".join(map(self.pieces.__getitem__, WORD_PIECES.findall(text.lower()))) + self.end
        if NOT_SPACE.search(text):
            return self.whole(text) + self.end
        return b"".join(map(self.runs.__getitem__, text.split())) + self.end


@lru_cache(maxsize=2)
def piece_counter(path: str) -> PieceCounter:
    return PieceCounter(path)


@lru_cache(maxsize=2)
def word_encoder(path: str, end_id: int = 1) -> WordEncoder:
    return WordEncoder(path, end_id)
