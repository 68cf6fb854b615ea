"""Token ids of whole texts by the tokenizers library, a distinct word at a time.

The vocabulary with word ends drops white space, and none of its normalising or splitting steps looks
across ASCII white space, so a text's ids are its words' ids one after the other. Words are kept as UTF-8
bytes and looked up in a bounded per-process table; only words not seen before reach the library, whole
or, for words of common Latin letters and signs, as distinct pieces of the pre-tokenizer's pattern.
"""

from __future__ import annotations

from itertools import chain

import numpy as np

from ._shared import GrowingRows, NumberedWords

#: Vocabulary file within the folder of public tokenizers; id that ends a document.
VOCABULARY, END_ID = "word_bpe_49k.json", 1
#: Words kept in a process's table before it starts anew.
MOST_WORDS = 800_000
END = b" end"


def vocabulary_path(name: str = VOCABULARY) -> str:
    from fieldindex import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordTokens:
    def __init__(self, path: str, most: int = MOST_WORDS):
        import re

        from tokenizers import Tokenizer

        self.library, self.most = Tokenizer.from_file(path), most
        self.library.no_truncation()
        self.library.no_padding()
        self.model = self.library.model
        # fixed values: the vocabulary's pre-tokenizer pattern, where letters and digits are of ODD's complement
        self.pieces = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\w\s]|_)+| ").findall
        self.odd = re.compile(r"[^ !-~¡-¬®-±´-¸º»¿-įĲ-ž]|<\|").search
        visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
        self.shown = {b: chr(b) for b in visible} | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in set(visible))}
        self.restart()

    def restart(self) -> None:
        self.index, self.known = NumberedWords(), {}
        self.rows, self.pool = GrowingRows(np.uint16), GrowingRows(np.uint16)

    def learn(self, words: list[bytes]) -> None:
        """Append the rows of words, in their order."""
        text = b" ".join(words).decode("utf-8", "replace")
        if not self.odd(text):
            self.rows.extend(*self.plain(len(words), text))
            return
        odd = [self.odd(w.decode("utf-8", "replace")) is not None for w in words]
        own = GrowingRows(np.uint16)
        plain = [w for w, o in zip(words, odd, strict=True) if not o]
        if plain:
            own.extend(*self.plain(len(plain), b" ".join(plain).decode()))
        found = [e.ids for e in self.library.encode_batch_fast([w.decode("utf-8", "replace") for w, o in zip(words, odd, strict=True) if o], add_special_tokens=False)]
        own.extend(np.array(list(chain.from_iterable(found)), np.uint16), np.array([len(f) for f in found], np.int64))
        place = np.empty(len(words), np.int64)
        place[np.argsort(odd, kind="stable")] = np.arange(len(words))
        self.rows.extend(*own.take(place))

    def plain(self, count: int, text: str) -> tuple[np.ndarray, np.ndarray]:
        """(ids, lengths) of words joined by spaces, by their pieces."""
        pieces = self.pieces(text.lower())
        new = sorted(set(pieces).difference(self.known))
        spelt = [p if p.isascii() else p.encode().decode("latin-1").translate(self.shown) for p in new]
        found = [[t.id for t in self.model.tokenize(p)] if p != " " else [] for p in spelt]
        self.known.update(zip(new, range(self.pool.rows, self.pool.rows + len(new)), strict=True))
        self.pool.extend(np.array(list(chain.from_iterable(found)), np.uint16), np.array([len(f) for f in found], np.int64))
        rows = np.fromiter(map(self.known.__getitem__, pieces), np.int64, len(pieces))
        flat, lengths = self.pool.take(rows)
        word_of = np.cumsum(rows == self.known[" "]) if count > 1 else np.zeros(len(rows), np.int64)
        return flat, np.bincount(word_of, lengths, count).astype(np.int64)

    def encode(self, texts: list[bytes], end_id: int | None = END_ID) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after the other, number of ids of each)."""
        if end_id is None:
            split = [t.split() for t in texts]
        else:  # an own word, which no text can hold, stands for the end
            split = [[*t.split(), END] for t in texts]
        words = list(chain.from_iterable(split))
        if len(self.index) > self.most:
            self.restart()
        rows = np.fromiter(map(self.index.__getitem__, words), np.int64, len(words))
        if self.index.new:
            new, self.index.new = self.index.new, []
            if END in new:  # the rows are appended in the order of the words' numbers
                i = new.index(END)
                if i:
                    self.learn(new[:i])
                self.rows.extend(np.array([end_id], np.uint16), np.array([1], np.int64))
                new = new[i + 1:]
            if new:
                self.learn(new)
        flat, lengths = self.rows.take(rows)
        ends = np.cumsum([len(s) for s in split])
        running = np.concatenate([[0], np.cumsum(lengths)])
        return flat, np.diff(np.concatenate([[0], running[ends]]))


_PROCESS: dict[str, WordTokens] = {}


def word_tokens(path: str, most: int = MOST_WORDS) -> WordTokens:
    """This process's encoder; Python workers keep it from task to task, with the table size last asked for."""
    if path not in _PROCESS:
        _PROCESS[path] = WordTokens(path, most)
    _PROCESS[path].most = most
    return _PROCESS[path]
