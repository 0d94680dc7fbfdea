"""Texts to token ids with the libraries' tokenizers, each distinct word once.

Both kinds of encoder give the ids that the library gives for the whole text.
The word tokenizer drops white space and never joins what it separates, so a
text may be cut at blanks and line ends, and a word's ids looked up when the
same word was encoded before.
"""

from __future__ import annotations

import unicodedata
from array import array
from collections.abc import Callable, Iterable
from itertools import islice
from string import punctuation

import numpy as np

#: Words whose ids a task remembers, about, and those that stay for the next task: the first met, which are the frequent ones.
REMEMBERED = 400_000
KEPT = 100_000


def _byte_chars() -> dict[int, str]:
    """The character that stands for each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}


BYTE_CHARS = _byte_chars()


class _Known(dict):
    """Ids by word; asks ``learn`` for those of a word that it does not have."""

    def __init__(self, learn: Callable[[str], bytes], words: Iterable = ()):
        super().__init__(words)
        self.learn = learn

    def __missing__(self, word: str) -> bytes:
        stem = word.rstrip(punctuation)
        if stem and len(stem) < len(word) and _ends_in_letter(stem):
            # "word.." is "word" and ".." to the pre-tokenizer, which parts letters from marks
            found = self[stem] + self[word[len(stem) :]]
            if len(stem) < len(word) - 1:  # rarely the same again
                return found
        else:
            found = self.learn(word)
        self[word] = found
        return found


class WordIds:
    """Ids by a ``tokenizers`` file whose pre-tokenizer drops white space.

    Strings of special tokens in a text are ordinary text, as the vocabulary's
    notes advise.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.model = self.tokenizer.model
        self.dtype = np.uint16 if self.tokenizer.get_vocab_size() <= 1 << 16 else np.uint32
        self.code = "H" if self.dtype is np.uint16 else "I"
        self.known = _Known(self._learn, {"": b""})

    def _plain(self, word: str) -> bytes:
        """Ids of letters in lower case by the model itself."""
        chars = word if word.isascii() else word.encode().decode("latin-1").translate(BYTE_CHARS)
        return array(self.code, [x.id for x in self.model.tokenize(chars)]).tobytes()

    def _learn(self, word: str) -> bytes:
        """Ids of a new word: plain Latin ones by the model, others by the whole tokenizer."""
        if word.isalpha():
            if word.isascii() or (max(word) < "\u0250" and "\u0130" not in word and unicodedata.is_normalized("NFC", word)):
                low = word.lower()
                return self._plain(word) if low == word else self.known.get(low) or self._plain(low)
        return np.asarray(self.tokenizer.encode([word], is_pretokenized=True, add_special_tokens=False).ids, self.dtype).tobytes()

    def trim(self) -> None:
        """Forget all but the first ``KEPT`` words."""
        self.known = _Known(self._learn, islice(self.known.items(), KEPT))

    def encode(self, texts: Iterable[str | None]) -> list[bytes]:
        """Little-endian ids of each text; none for null."""
        if len(self.known) > REMEMBERED:
            self.trim()
        known = self.known.__getitem__
        return [b"".join(map(known, (x or "").replace("\n", " ").split(" "))) for x in texts]


def _ends_in_letter(word: str) -> bool:
    """Whether a word still ends in a letter once it is composed and in lower case (U+0130 does not)."""
    last = word[-1]
    return last.isalpha() and (last.isascii() or unicodedata.category(unicodedata.normalize("NFC", word).lower()[-1])[0] == "L")


def word_ids(path: str) -> WordIds:
    """The encoder of a file that this process has, with the words it remembers from task to task.

    It hangs on the library's module: the functions of this package reach workers
    by value, and their own globals end with a task.
    """
    import tokenizers

    held = tokenizers.__dict__.setdefault("_held_word_ids", {})
    if path not in held:
        held[path] = WordIds(path)
    return held[path]


def ranked_encoder(path: str):
    """A ``tiktoken`` encoder of a rank file; text of special tokens is ordinary."""
    import base64

    import tiktoken

    from commflow import _tokenizer_assets

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("ranked", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
