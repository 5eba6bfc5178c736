"""Token ids of a public tokenizer, and files in the shared folder.

``word_bpe_49k`` drops white space, and neither its rules nor its special tokens join text across it, so it
encodes a text as the concatenation of its words and ids are remembered per word. Texts come in blocks: Arrow
splits a block and numbers its distinct words, each of these is looked up once, and the texts' ids are gathered
as arrays. A tokenizer file of any other kind encodes whole texts.

A task remembers words in two generations: a word that the younger one lacks is taken over from the older or
learnt; when the younger is full it becomes the older, so words in use stay and memory is bounded. A new word of Latin letters and then ASCII punctuation has known
pre-tokens (letters; the punctuation), and the letters go straight to the tokenizer's BPE model; all other
words take the whole pipeline.
"""

from __future__ import annotations

import json
import uuid
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .common import split_words

END_ID = 2
PUNCTUATION = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
GENERATION = 120_000  # words; about 200 bytes each


def default_path() -> str:
    from boxforest import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_characters() -> dict[int, str]:
    """The characters that stand for bytes in byte-level vocabularies: printable ones for themselves, the
    others counted up from 256."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    return {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}


class Memory(dict):
    """Ids by word; a word that is not here comes from the older generation or is learnt."""

    def __init__(self, learn, older):
        self.learn, self.older = learn, older

    def __missing__(self, word: bytes) -> bytes:
        ids = self.older.get(word)
        if ids is None:
            ids = self.learn(word)
        self[word] = ids
        return ids


class WordIds:
    """Ids of whole texts as little-endian unsigned 32-bit integers, the end id appended."""

    def __init__(self, path: str | None = None, end_id: int = END_ID, bound: int = GENERATION):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core
        from tokenizers import Tokenizer

        path = path or default_path()
        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.model._resize_cache(0)  # words are remembered here
        self.end_id, self.known, self.bound = end_id, Memory(self._learn, {}), bound
        self.largest = max(end_id, self.tokenizer.get_vocab_size() - 1)
        plan = lambda part: json.loads(part.__getstate__()) if part else {}  # noqa: E731  without the vocabulary
        split = [x for x in plan(self.tokenizer.pre_tokenizer).get("pretokenizers", []) if x["type"] == "Split"]
        norms = [x["type"] for x in plan(self.tokenizer.normalizer).get("normalizers", [])]
        self.by_word = norms == ["NFC", "Replace", "Lowercase"] and len(split) == 1 and split[0]["pattern"] == {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}
        self.characters, self.tails = byte_characters(), Memory(self._whole, {"": b""})

    def _whole(self, text: str) -> bytes:
        return array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def _letters(self, core: str) -> bytes:
        """Ids of lower-case Latin letters by the BPE model alone."""
        if not core.isascii():
            core = core.encode().decode("latin-1").translate(self.characters)
        return array("I", [t.id for t in self.model.tokenize(core)]).tobytes()

    def _learn(self, word: bytes) -> bytes:
        if word.isalpha() and len(word) <= 64:  # ASCII letters
            low = word.lower()
            return self._letters(low.decode()) if low == word else self.known[low]
        text = word.decode("utf-8", "replace")  # lone surrogates
        low = text.lower()
        core = low.rstrip(PUNCTUATION)
        if not core.isalpha() or len(core) > 64 or max(core) > "\u024f" or "\u0130" in text:
            return self._whole(text)
        if core == text:
            return self._letters(core)
        return self.known[core.encode()] + self.tails[low[len(core) :]]

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after the other, each with the end id, and where each text's ids end; a null
        or empty text is the end id alone."""
        texts = pc.fill_null(texts.cast(pa.string()), "")
        if not self.by_word:
            found = [np.frombuffer(self._whole(t) if t else b"", np.uint32) for t in texts.to_pylist()]
            ends = np.cumsum([len(x) + 1 for x in found])
            return np.concatenate([x for f in found for x in (f, [self.end_id])] or [[]]).astype(np.uint32), ends
        if len(self.known) > self.bound:
            self.known, self.tails = Memory(self._learn, dict(self.known)), Memory(self._whole, {"": b""})
        words, at, word_ends = split_words(texts)
        ids = list(map(self.known.__getitem__, words))
        pool = np.frombuffer(b"".join(ids), np.uint32)
        sizes = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
        begin, n = np.cumsum(sizes) - sizes, sizes[at]
        placed = np.concatenate(([0], np.cumsum(n)))
        ends = placed[word_ends] + np.arange(1, len(texts) + 1)
        own = np.ones(placed[-1] + len(texts), bool)
        own[ends - 1] = False
        out = np.full(len(own), self.end_id, np.uint32)
        out[own] = pool[np.repeat(begin[at] - placed[:-1], n) + np.arange(placed[-1])]
        return out, ends

    def many(self, texts: list[str | None]) -> Iterator[bytes]:
        """The ids of each text, as little-endian integers."""
        ids, ends = self.encode(pa.array(texts, pa.string()))
        for a, b in zip([0, *ends], ends):
            yield ids[a:b].astype("<u4").tobytes()


def open_fs(uri: str):
    """(file system, path) of a folder; any scheme that Arrow knows, plain paths are local."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


class AtomicFile:
    """A file that appears under its name only when complete; a repeated task replaces it by the same bytes."""

    def __init__(self, folder_uri: str, name: str):
        self.fs, self.folder = open_fs(folder_uri)
        self.fs.create_dir(self.folder, recursive=True)
        self.path = f"{self.folder}/{name}"
        self.temp = f"{self.folder}/.{name}.{uuid.uuid4().hex}"
        self.out, self.at = self.fs.open_output_stream(self.temp), 0

    def write(self, data: bytes) -> int:
        """Appends; returns the offset at which the data begin."""
        at = self.at
        self.out.write(data)
        self.at += len(data)
        return at

    def close(self) -> str:
        """Ends the file under its temporary path, which is returned."""
        self.out.close()
        return self.temp

    def commit(self) -> str:
        self.fs.move(self.close(), self.path)
        return self.path
