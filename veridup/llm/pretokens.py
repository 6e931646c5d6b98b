"""Encoding whole texts through a bounded memo of their pieces, for libraries whose per-call cost dominates."""

from __future__ import annotations

import os
from array import array

from .common import worker_memo

ID_TYPE = "I" if array("I").itemsize == 4 else "L"


class _Irregular(Exception):
    """White space other than single blanks and line feeds, where cutting before each of them would not be safe."""


#: ASCII signs that end a chunk and never join the letters before them in one pre-token.
SIGNS = "!#$%&()*+,-./:;<=>?@[]^_`{|}~"

#: Up to here a letter's lower case is one letter everywhere, and no two letters compose.
LAST_PLAIN_LETTER = "\u012f"
#: Byte-level vocabularies write a printable byte as itself and the others as the signs from U+0100 on, in order.
PRINTABLE = {*range(33, 127), *range(161, 173), *range(174, 256)}
BYTE_SIGNS = {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in PRINTABLE)}


class ChunkEncoder:
    """Ids of whole texts as little-endian unsigned 32-bit integers, equal to the library's for the whole text.

    A text is cut only where the tokenizer's own splitting always cuts too, before a single blank or line feed, and
    each distinct chunk is encoded once per worker by the `tokenizers` library; a text with runs of white space, tabs
    or rarer blanks is encoded whole. A chunk of letters and closing signs is put together from the ids of its letters
    and those of its signs, so that a word is encoded once whatever follows it.
    The memos hold at most `room` entries of at most 40 characters, some 150 MB: when the younger half is full it becomes the
    older one, whose entries return when they are met again, so memory stays bounded and frequent chunks stay known.

    `blank_leads` says whether a blank belongs to the chunk that follows it (byte-level vocabularies) or is dropped;
    in the latter case the tokenizer must fold case, and ASCII words are looked up in lower case.
    """

    def __init__(self, path: str, blank_leads: bool, room: int = 1_000_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.blank_leads, self.room = blank_leads, room
        self.mark, self.merge = "\u0120" if blank_leads else "", self.tokenizer.model.tokenize
        self.memo: dict[str, bytes] = {}
        self._age()

    def _age(self) -> None:
        self.old, self.memo = self.memo, {}
        self.signs: dict[str, bytes] = {"": b""}

    def _encode(self, texts: list[str]) -> list[bytes]:
        return [array(ID_TYPE, e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _spelt(self, word: str) -> str | None:
        """A word of letters in the signs of the vocabulary, after the tokenizer's own folding; None where that is not sure."""
        if not word.isalpha() or len(word) > 40:
            return None
        if not self.blank_leads:
            if not word.isascii() and max(word) > LAST_PLAIN_LETTER:
                return None
            word = word.lower()
        return word if word.isascii() else word.encode().decode("latin-1").translate(BYTE_SIGNS)

    def _learn(self, part: str) -> bytes:
        """Ids of a chunk that the memo lacks. It enters the memo unless it is long, or a word with signs whose word is new.

        A word of letters goes straight to the merges, its bytes written as the signs that byte-level vocabularies use.
        """
        if not part.isprintable() and not (part[:1] == "\n" and part[1:].isprintable() and len(part) > 1):
            raise _Irregular
        ids = self.old.get(part)
        if ids is not None:
            self.memo[part] = ids
            return ids
        word = part.rstrip(SIGNS)
        bare = len(word) == len(part)
        spelt = word if self.blank_leads and len(word) <= 40 and word.isascii() and word.isalpha() else self._spelt(word)
        if spelt is None:
            ids = self._encode([" " + part if self.blank_leads and part[0] != "\n" else part])[0]
            if len(part) <= 40:
                self.memo[part] = ids
            return ids
        if bare:
            self.memo[part] = ids = array(ID_TYPE, [t.id for t in self.merge(self.mark + spelt)]).tobytes()
            return ids
        ids = self.memo.get(word)
        if ids is None:
            ids = self.old.get(word)
            if ids is None:
                self.memo[word] = ids = array(ID_TYPE, [t.id for t in self.merge(self.mark + spelt)]).tobytes()
                return ids + self._tail(part[len(word) :])
            self.memo[word] = ids
        ids += self._tail(part[len(word) :])
        if len(part) <= 40:
            self.memo[part] = ids
        return ids

    def _tail(self, tail: str) -> bytes:
        ids = self.signs.get(tail)
        if ids is None:
            self.signs[tail] = ids = self._encode([tail])[0]
        return ids

    def _head(self, part: str) -> bytes:
        """The ids of a text's first chunk where a blank counts: it has none."""
        if not part.isprintable():
            raise _Irregular
        if part.isascii() and part.isalpha():
            return array(ID_TYPE, [t.id for t in self.merge(part)]).tobytes()
        return self._encode([part])[0] if part else b""

    def encode(self, texts: list[str]) -> list[bytes]:
        if len(self.memo) + len(self.signs) > self.room // 2:
            self._age()
        out = []
        for text in texts:
            try:
                out.append(b"".join(self._pieces(text)))
            except _Irregular:
                out.append(self._encode([text])[0])
        return out

    def _pieces(self, text: str) -> list[bytes]:
        """The ids of a text's chunks. What is irregular is never in the memo: an empty chunk, from blanks side by side or at
        the end, a line feed alone but at the end, and signs that are not printable."""
        # A line feed stays with what follows it.
        parts = (text.replace("\n", " \n") if "\n" in text else text).split(" ")
        ids = list(map(self.memo.get, parts))
        first, last = parts[0], len(parts) - 1
        if self.blank_leads or not first:
            ids[0] = self._head(first) if first else b""
        if None in ids:
            for k, x in enumerate(ids):
                if x is None:
                    part = parts[k]
                    if part == "\n" and k == last:
                        ids[k] = self._tail(part)
                    elif part and part != "\n":
                        ids[k] = self._learn(part)
                    else:
                        raise _Irregular
        return ids


def encoder(path: str, blank_leads: bool) -> ChunkEncoder:
    """One encoder per worker process, for the vocabulary last asked for; freed when another step asks for its memo."""
    memo, key = worker_memo("tokens"), (path, blank_leads)
    if key not in memo:
        memo.clear()
        memo[key] = ChunkEncoder(path, blank_leads)
    return memo[key]
