"""Token ids, equal to those of the ``tokenizers`` library on whole texts, in less time."""

from __future__ import annotations

import base64
import os
import re

import numpy as np

EMPTY = np.empty(0, dtype="<u4")


def load(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


class WordEndEncoder:
    """Ids of a BPE file with word ends that lower-cases and drops white space.

    No pre-token holds white space, so a text splits at ASCII white space into
    words that encode on their own, and a word of letters and trailing ASCII marks
    into these two; the case of A-Z means nothing.  Words come back often: their
    ids are kept, at most ``most`` of them, and the memo starts anew when it is
    full.  New words go to the library in one call, parted by a NUL that is a token
    of its own.  Texts with a NUL or a special token's opening are encoded whole.
    """

    _odd = re.compile(b"<\\||\x00").search
    _marks = b".,;:!?*#$%&|)"

    def __init__(self, path: str, most: int = 1_000_000):
        self.tokenizer, self.most = load(path), most
        self.memo: dict[bytes, bytes] = {}
        mark = self.tokenizer.encode("\x00", add_special_tokens=False).ids
        self.mark = mark[0] if len(mark) == 1 else None

    def _ids(self, text: str) -> np.ndarray:
        return np.asarray(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype="<u4")

    def _learn(self, words: list[bytes]) -> None:
        """Put the words into the memo, those that end in marks by way of their parts."""
        memo, parted, new = self.memo, [], set()
        for word in words:
            base = word.rstrip(self._marks)
            if len(base) < len(word) and base and 97 <= base[-1] <= 122:
                marks = word[len(base) :]
                parted.append((word, base, marks))
                if base not in memo:
                    new.add(base)
                if marks not in memo:
                    new.add(marks)
            else:
                new.add(word)
        if new:
            ids = self._ids(b" \x00 ".join(new).decode())
            ends = np.append(np.flatnonzero(ids == self.mark), len(ids)) * 4
            raw, start = ids.tobytes(), 0
            for word, end in zip(new, ends.tolist(), strict=True):
                memo[word] = raw[start:end]
                start = end + 4
        for word, base, marks in parted:
            memo[word] = memo[base] + memo[marks]

    def encode(self, text: bytes | None) -> np.ndarray:
        """Ids of one UTF-8 text; null counts as empty."""
        if not text:
            return EMPTY
        if self.mark is None or self._odd(text):
            return self._ids(text.decode())
        words, memo = text.lower().split(), self.memo
        new = {w for w in words if w not in memo}
        if new:
            if len(memo) + len(new) > self.most:
                memo.clear()
                new = set(words)
            self._learn(list(new))
        return np.frombuffer(b"".join([memo[w] for w in words]), dtype="<u4")


class RankEncoder:
    """Ids of a byte-level BPE file, taken from the same vocabulary as ranks where both agree.

    The rank form is several times faster.  It is used for texts of Latin letters
    and common punctuation whose white-space delimited runs are short; any other
    text, or one with a special token's opening, goes to ``tokenizers`` whole, which
    is loaded when the first such text comes.
    """

    _strange = re.compile("<\\||[^\x00-\x1b\x20-\x84\x86-\x9f\xa1-ɏ‐-‧€]").search

    _blanks = (" " * 500, "\n" * 500)

    def __init__(self, path: str, ranks_path: str, longest: int = 2000):
        from focusmatch import _tokenizer_assets
        import tiktoken

        self.path, self.longest, self._tokenizer = path, longest, None
        with open(ranks_path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.ranks = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    @property
    def tokenizer(self):
        if self._tokenizer is None:
            self._tokenizer = load(self.path)
        return self._tokenizer

    def _odd(self, text: str) -> bool:
        """Whether a text has characters on which the two forms may differ."""
        if text.isascii():
            return "<|" in text or any(c in text for c in "\x1c\x1d\x1e\x1f")
        return self._strange(text) is not None

    def _long(self, text: str) -> bool:
        """Whether some run without white space is longer than ``longest``."""
        half = self.longest // 2  # such a run covers a whole one of these windows
        if all(text.find(" ", k, k + half) >= 0 for k in range(0, len(text) - half + 1, half)):
            return False
        return max(map(len, text.split()), default=len(text)) > self.longest

    def encode(self, text: str | None) -> np.ndarray:
        """Ids of one text; null counts as empty."""
        if not text:
            return EMPTY
        if self._odd(text) or self._long(text) or any(b in text for b in self._blanks):
            return np.asarray(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype="<u4")
        return np.asarray(self.ranks.encode_ordinary(text), dtype="<u4")


_SHARED: dict[tuple, object] = {}


def shared(kind, *args):
    """One encoder of each kind per worker process."""
    if (kind, args) not in _SHARED:
        _SHARED[kind, args] = kind(*args)
    return _SHARED[kind, args]
