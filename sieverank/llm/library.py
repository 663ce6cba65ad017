"""The tokenizers library inside Python workers, fed piece by piece."""

from __future__ import annotations

import json
import os

import numpy as np

from . import pieces

#: Pieces that go to the library as one text.
_JOINED = 64

_built: dict[int, "Library"] = {}


class Library:
    """A tokenizer file, its added tokens, and a memo of encoded pieces."""

    def __init__(self, description: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(description)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        parsed = json.loads(description)
        self.added = [x["content"] for x in parsed["added_tokens"]]
        self.lengths = byte_lengths(self.tokenizer)
        self.memo = pieces.Memo(self._encode)

    def _batch(self, texts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the pieces end to end, and the number of each.

        A piece that starts with a space and a word's character encodes alike
        wherever it stands, so many such pieces go to the library as one text;
        tokens spell bytes, so running sums of their lengths tell the pieces apart.
        """
        free = [k for k, w in enumerate(words) if w[0] == " " and len(w) > 1 and not w[1].isspace()]
        texts = ["".join([words[k] for k in free[a : a + _JOINED]]) for a in range(0, len(free), _JOINED)]
        ids = np.array([i for x in self._batch(texts) for i in x], dtype=np.uint32)
        ends = np.cumsum([len(words[k].encode()) for k in free])
        spelled = np.cumsum(self.lengths[ids])
        upto = np.searchsorted(spelled, ends, side="left") + 1
        if not np.array_equal(spelled[upto - 1], ends):
            raise ValueError("a token of this tokenizer crosses a space; pieces would not do")
        sizes = np.zeros(len(words), dtype=np.int64)
        sizes[free] = np.diff(upto, prepend=0)
        mine = np.zeros(len(words), dtype=bool)
        mine[free] = True
        rest = np.flatnonzero(~mine)
        alone = self._batch([words[k] for k in rest])
        sizes[rest] = list(map(len, alone))
        own = np.array([i for x in alone for i in x], dtype=np.uint32)
        return pieces.laid_out([(np.array(free, dtype=np.int64), ids, sizes[free]), (rest, own, sizes[rest])], len(words))

    def whole(self, text: str) -> list[int]:
        return self.tokenizer.encode(text, add_special_tokens=False).ids

    def encode(self, column):
        """uint32 ids of each row, for a byte-level pre-tokenizer that keeps spaces."""
        return pieces.encode_rows(column, pieces.spaced_pieces, self.memo, self.added, self.whole)


def byte_lengths(tokenizer) -> np.ndarray:
    """Bytes that each id of a byte-level vocabulary stands for; an added token stands for its own text."""
    added = {k: len(v.content.encode()) for k, v in tokenizer.get_added_tokens_decoder().items()}
    vocab = tokenizer.get_vocab(with_added_tokens=True)
    out = np.zeros(max(vocab.values()) + 1, dtype=np.int64)
    for token, k in vocab.items():
        out[k] = added.get(k, len(token))
    return out


def library(broadcast) -> Library:
    """One per worker process and tokenizer, kept over tasks."""
    text = broadcast.value
    key = hash(text)
    if key not in _built:
        _built.clear()
        _built[key] = Library(text)
    return _built[key]


def description(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        return f.read()
