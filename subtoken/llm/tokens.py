"""Token ids of whole texts, by the tokenizers library, with a bounded table of the words already encoded.

The vocabulary word_bpe_49k lower-cases, drops white space before it splits, and splits letters from marks. So a
text's ids are those of its words, end to end: a word is given to the library once per worker while the table has
room, and a mark that ends it apart. A text's new words go to it in one call, and the places of the ids in that call's
text tell whose they are. Texts that hold the start of a special token go to the library whole.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from subtoken.llm import common

#: Words that a worker's table holds; beyond it, the library encodes them for each text.
ROOM = 500_000
#: Marks that are split from a letter before them, and the letters.
END, LETTER = frozenset(b".,!?:;"), frozenset(b"abcdefghijklmnopqrstuvwxyz")
_tables: dict[str, _Runs] = {}


class _Runs(dict):
    """Word -> its ids as little-endian 32-bit integers."""

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.encode = Tokenizer.from_file(path).encode

    def whole(self, text: bytes) -> bytes:
        return np.array(self.encode(text.decode("utf-8", "surrogatepass"), add_special_tokens=False).ids, "<u4").tobytes()

    def learn(self, words: set[bytes]) -> dict[bytes, bytes]:
        """The ids of words that the table lacks, by one call of the library for all of them; those that fit are kept."""
        marked = {w for w in words if len(w) > 1 and w[-1] in END and w[-2] in LETTER}
        stems = (words - marked) | {w[:-1] for w in marked} | {w[-1:] for w in marked}
        asked = [w for w in stems if w not in self]
        texts = [w.decode("utf-8", "surrogatepass") for w in asked]
        found = self.encode(" ".join(texts), add_special_tokens=False)
        ids, starts = np.array(found.ids, "<u4").tobytes(), [o[0] for o in found.offsets]
        begins = np.cumsum([0] + [len(x) + 1 for x in texts])
        cuts = (np.searchsorted(starts, begins) * 4).tolist()
        new = {w: ids[i:j] for w, i, j in zip(asked, cuts[:-1], cuts[1:], strict=True)}
        for w in marked:
            stem, mark = w[:-1], w[-1:]
            new[w] = (new[stem] if stem in new else self[stem]) + (new[mark] if mark in new else self[mark])
        for w, x in new.items():
            if len(self) >= ROOM:
                break
            if len(w) <= 64:
                self[w] = x
        return new


def encoder(path: str) -> Callable[[bytes], bytes]:
    """A function from a text's UTF-8 to its ids, as little-endian 32-bit integers. One table per worker process."""
    runs = _tables.get(path)
    if runs is None:
        runs = _tables[path] = _Runs(path)
    find = runs.get

    def ids(text: bytes) -> bytes:
        if b"<|" in text:
            return runs.whole(text)
        words = text.lower().split()
        got = list(map(find, words))
        if None in got:
            new = runs.learn({w for w, x in zip(words, got, strict=True) if x is None})
            got = [new[w] if x is None else x for w, x in zip(words, got, strict=True)]
        return b"".join(got)

    return ids


def release() -> None:
    """Drops this worker's tables, for operators that need the memory and no ids."""
    _tables.clear()
    common.trim()


def vocabulary() -> str:
    """The path of the vocabulary that the contracts name."""
    from subtoken import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")
