"""Byte-pair encoding of distinct words by a depth-first walk over their trie, and decoding.

A prefix's encoding is settled by its last token: the tokens before it are the encoding of
the shorter prefix. A token can follow another one only if merging both from scratch gives
just these two, which is told by taking both apart again. So a trie node needs one state, its last token, found among the
vocabulary's suffixes of the path, and words that share a prefix share that work. New words of
a chunk are sorted, which is the depth-first order of their trie; the walk keeps the states of the
current path and drops what lies below the point where the next word branches off.

Merging rules come from a public vocabulary file; nothing is trained.

Defined results: a null text is empty and has no tokens. Strings of special tokens inside a text are those
tokens, as in the tokenizers library. Every row is encoded by itself, whatever its doc_id.
"""

from __future__ import annotations

import hashlib
import json
import unicodedata
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm import pretokens
from anglestream.llm.shared import documents

END = "</w>"


@cache
def byte_alphabet() -> tuple[str, ...]:
    """Printable stand-in of each byte: itself where it is printable Latin-1, else the next free code point from 256 on."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    out, free = [], 256
    for b in range(256):
        out.append(chr(b if b in plain else free))
        free += b not in plain
    return tuple(out)


class WordEncoder:
    """Encodes sorted words with the vocabulary file of the tokenizers library at ``path``."""

    def __init__(self, path: str):
        model = json.load(open(path, encoding="utf-8"))
        self.special = {x["content"]: x["id"] for x in model["added_tokens"]}
        vocabulary: dict[str, int] = model["model"]["vocab"]
        self.tokens = {i: x for x, i in (vocabulary | self.special).items()}
        #: a token's age: how late merging can make it; atoms come first
        self.age, self.text = {}, []
        for x in vocabulary:
            if len(x.removesuffix(END)) == 1:
                self._add(x)
        #: by age: the two parts a token is merged from; an atom has none
        self.parts: list[tuple[int, int] | None] = [None] * len(self.text)
        self.merge: dict[tuple[int, int], int] = {}
        for x in model["model"]["merges"]:
            left, right = x.split(" ") if isinstance(x, str) else x
            made = left + right
            if made not in self.age:
                self._add(made)
                self.parts.append((self.age[left], self.age[right]))
            self.merge.setdefault((self.age[left], self.age[right]), self.age[made])
        self.id = [vocabulary[x] for x in self.text]
        self.longest = max(len(x.removesuffix(END)) for x in self.text)
        self.memo: dict[tuple[int, int], bool] = {}
        usable = [self.parts[t] is None or self.can_follow(*self.parts[t], below=t) for t in range(len(self.text))]
        self.inner = {x: t for x, t in self.age.items() if usable[t] and not x.endswith(END)}
        self.final = {x.removesuffix(END): t for x, t in self.age.items() if usable[t] and x.endswith(END)}
        self.size = [len(x.removesuffix(END)) for x in self.text]

    def _add(self, token: str) -> None:
        self.age[token] = len(self.text)
        self.text.append(token)

    def can_follow(self, left: int, right: int, below: int = 1 << 60) -> bool:
        """Whether merging never joins something across the boundary of two tokens.

        Both are taken apart again, the younger first; what touches the boundary at each moment must not
        have a merge that would have come before the part just undone was made. below: merges from this age on do not count."""
        limit = below
        while True:
            made = self.merge.get((left, right))
            if made is not None and made < limit:
                return False
            a, b = self.parts[left], self.parts[right]
            if a is None and b is None:
                return True
            # undo the younger of the two; at equal age the merge further left came first
            if a is not None and (b is None or left > right):
                limit, left = left, a[1]
            else:
                limit, right = right + 1, b[0]

    def last_token(self, path: str, states: list[int], known: dict[str, int]) -> int | None:
        """Last token of the path's encoding; states: those of all its proper prefixes; known: the tokens that may end here."""
        n, memo = len(path), self.memo
        for at in range(max(0, n - self.longest), n):
            token = known.get(path[at:])
            if token is None:
                continue
            if not at:
                return token
            pair = (states[at - 1], token)
            fits = memo.get(pair)
            if fits is None:
                if len(memo) > 1 << 20:
                    memo.clear()
                fits = memo[pair] = self.can_follow(*pair)
            if fits:
                return token
        return None

    def encode(self, words: list[str]) -> list[list[int]]:
        """Ids of each of some words."""
        alphabet = byte_alphabet()
        spelled = [w if w.isascii() and w.isprintable() else "".join(alphabet[b] for b in w.encode()) for w in words]
        out: list[list[int]] = [[] for _ in words]
        states: list[int] = []  # last token of each prefix on the current path
        before = ""
        for k in sorted(range(len(words)), key=spelled.__getitem__):
            word = spelled[k]
            common = 0
            for a, b in zip(before, word, strict=False):
                if a != b:
                    break
                common += 1
            del states[common:]
            for i in range(len(states), len(word) - 1):
                states.append(self.last_token(word[: i + 1], states, self.inner))
            before = word
            token, at, ids = self.last_token(word, states, self.final), len(word), []
            while True:
                ids.append(self.id[token])
                at -= self.size[token]
                if not at:
                    break
                token = states[at - 1]
            ids.reverse()
            out[k] = ids
        return out


def normalised(text: str) -> str:
    if not text.isascii():
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
    return text.lower()


_codecs: dict[str, tuple[WordEncoder, pretokens.Lexicon]] = {}


def codec(path: str) -> tuple[WordEncoder, pretokens.Lexicon]:
    """Encoder and known words of this worker."""
    if path not in _codecs:
        encoder = WordEncoder(path)
        _codecs[path] = encoder, pretokens.Lexicon(encoder.encode)
    return _codecs[path]


def encode_texts(texts: list[str], path: str) -> Iterator[tuple[np.ndarray, str]]:
    """(ids, decoded text) of each text."""
    encoder, lexicon = codec(path)
    names = encoder.tokens
    for _, some in pretokens.groups(texts):
        segments, owner, special = pretokens.split_special(some, encoder.special)
        cut = pretokens.Cut([normalised(x) for x in segments], spaces=False)
        known = lexicon.look_up(cut)
        ids, size = lexicon.expand(known)
        at = np.concatenate([[0], np.cumsum(size)])
        spelled = {int(k): " ".join(names[i] for i in lexicon.word(int(k))) for k in np.unique(known)}
        parts: list[tuple[list, list]] = [([], []) for _ in some]
        for s, i in enumerate(owner):
            lo, hi = cut.first[s], cut.first[s + 1]
            if hi > lo:
                parts[i][0].append(ids[at[lo] : at[hi]])
                parts[i][1].append(" ".join(map(spelled.__getitem__, known[lo:hi].tolist())))
            if s in special:
                parts[i][0].append(np.array([special[s]], np.uint32))
                parts[i][1].append(names[special[s]])
        for a, b in parts:
            yield (np.concatenate(a) if a else np.empty(0, np.uint32)), " ".join(b)


def tokenised(docs: DataFrame, path: str) -> DataFrame:
    """The rows with ids (array of int) and decoded; columns of the table by these names are replaced."""
    from pyspark.sql import types as T

    docs = docs.drop("ids", "decoded")

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            both = list(encode_texts(batch.column("text").fill_null("").to_pylist(), path))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([x.astype(np.int32) for x, _ in both], pa.list_(pa.int32())), pa.array([x for _, x in both], pa.string())], [*batch.schema.names, "ids", "decoded"])

    schema = T.StructType([*docs.schema.fields, T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("decoded", T.StringType())])
    return docs.mapInArrow(rows, schema)


def digests(docs: DataFrame, path: str) -> DataFrame:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            count, ids_sha, text_sha = [], [], []
            for ids, text in encode_texts(batch.column("text").fill_null("").to_pylist(), path):
                count.append(len(ids))
                ids_sha.append(hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest())
                text_sha.append(hashlib.sha256(text.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(count, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(rows, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    from anglestream import _tokenizer_assets

    return digests(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))
