"""Token ids of whole texts through the public word tokenizer, a batch of texts at a time.

The tokenizer's normaliser collapses white space and its splitter never crosses
it, so ids of a text are the ids of its chunks between ASCII white space in a
row (other white space stays inside a chunk, which the library then splits).
Chunks repeat; the library encodes each of a batch once, and most of them as
plain words with marks behind, whose ids stand side by side in few arrays.
"""

from __future__ import annotations

import os

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: ASCII marks that may close a chunk; the splitter keeps a run of them together.
_MARKS = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"
DEFAULT_FILE = "word_bpe_49k.json"


def default_path() -> str:
    from paretofold import _tokenizer_assets

    return _tokenizer_assets.path(DEFAULT_FILE)


#: Letters of Latin-1 only: normal form C already, lower-cased one by one, one word.
_PLAIN = "^[A-Za-z\u00aa\u00b5\u00ba\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+$"


def _gather(pool: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stretches of ``pool`` one behind the other, and their ends."""
    ends = np.cumsum(sizes)
    total = int(ends[-1]) if len(ends) else 0
    kind = np.int32 if max(total, len(pool)) < 1 << 31 else np.int64
    return pool[np.arange(total, dtype=kind) + np.repeat((starts - (ends - sizes)).astype(kind), sizes)], ends


class ChunkTokenizer:
    """``batch(texts)`` gives arrays of ids; at most ``most`` short chunks that aren't plain words are remembered, until ``forget``."""

    #: Characters of a chunk that is remembered.
    SHORT = 64

    def __init__(self, path: str | None = None, most: int = 100_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path or default_path())
        self.most, self.chunks = most, {}
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        size = max(vocabulary.values()) + 1
        self.kind = np.dtype("<u2") if size <= 1 << 16 else np.dtype("<u4")
        self.closes = np.zeros(size, dtype=bool)
        for token, i in vocabulary.items():
            self.closes[i] = token.endswith("</w>")

    def forget(self) -> None:
        """Drop what is remembered. Other tasks need the memory more."""
        self.chunks = {}

    def _encode(self, text: str) -> np.ndarray:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype=self.kind)

    def _chunk(self, text: str) -> np.ndarray:
        found = self.chunks.get(text)
        if found is None:
            found = self._encode(text)
            if len(text) <= self.SHORT:
                if len(self.chunks) >= self.most:
                    self.forget()
                self.chunks[text] = found
        return found

    def _words(self, words: list[str]) -> tuple[list[np.ndarray], list[np.ndarray]]:
        """Arrays of ids and of their numbers a word, many plain words a call; a word's last id is the only one that closes a word."""
        pools, sizes = [], []
        for at in range(0, len(words), 512):
            part = words[at : at + 512]
            ids = np.asarray(self.tokenizer.encode_batch_fast([" ".join(part)], add_special_tokens=False)[0].ids, dtype=self.kind)
            ends = np.flatnonzero(self.closes[ids]) + 1
            if len(ends) != len(part) or ends[-1] != len(ids):
                each = [self._encode(word) for word in part]
                ids, ends = np.concatenate(each), np.cumsum([len(x) for x in each])
            pools.append(ids)
            sizes.append(np.diff(ends, prepend=0))
        return pools, sizes

    def _chunks(self, chunks: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all the chunks in a row, and where each ends: a first part, then the marks behind it, if it is a plain word."""
        stems = pc.ascii_rtrim(chunks, characters=_MARKS)
        plain = pc.match_substring_regex(stems, _PLAIN)
        words = pc.utf8_lower(stems.filter(plain)).dictionary_encode()
        pools, sizes = self._words(words.dictionary.to_pylist())
        others = [self._chunk(x) for x in chunks.filter(pc.invert(plain)).to_pylist()]
        is_plain = plain.to_numpy(zero_copy_only=False)
        n_words = len(words.dictionary)
        part = np.zeros((len(chunks), 2), dtype=np.int64)  # 0 is the part without ids
        part[is_plain, 0] = words.indices.to_numpy() + 1
        part[~is_plain, 0] = np.arange(len(others)) + n_words + 1
        behind = (pc.binary_length(chunks).to_numpy() - pc.binary_length(stems).to_numpy()) * is_plain
        marked = np.flatnonzero(behind)
        numbers: dict[str, int] = {}
        part[marked, 1] = [numbers.setdefault(x[-n:], len(numbers)) for x, n in zip(chunks.take(pa.array(marked)).to_pylist(), behind[marked].tolist(), strict=True)]
        part[marked, 1] += n_words + len(others) + 1
        others += [self._chunk(x) for x in numbers]
        size = np.concatenate([np.zeros(1, np.int64), *sizes, np.array([len(x) for x in others], dtype=np.int64)])
        pool = np.concatenate([np.zeros(0, self.kind), *pools, *others])
        ids, ends = _gather(pool, (np.cumsum(size) - size)[part.ravel()], size[part.ravel()])
        return ids, ends[1::2]

    def batch(self, texts: pa.Array) -> list[np.ndarray]:
        """Ids of each text of a string column; null counts as empty."""
        split = pc.ascii_split_whitespace(texts.fill_null(""))
        coded = split.flatten().dictionary_encode()
        pool, stops = self._chunks(coded.dictionary)
        sizes, which = np.diff(stops, prepend=0), coded.indices.to_numpy()
        out, ends = _gather(pool, (stops - sizes)[which], sizes[which])
        bounds = np.concatenate(([0], ends))[split.offsets.to_numpy() - split.offsets[0].as_py()].tolist()
        return [out[a:b] for a, b in zip(bounds[:-1], bounds[1:], strict=True)]


#: Bytes of text tokenised at once; larger slices look each chunk up less often.
SLICE_BYTES = 8 << 20

_CACHE: dict[str, ChunkTokenizer] = {}


def tokenizer_for(path: str | None) -> ChunkTokenizer:
    """One per Python worker; a task that is done with it makes it ``forget``."""
    key = path or ""
    if key not in _CACHE:
        _CACHE[key] = ChunkTokenizer(path)
    return _CACHE[key]
