"""BPE encoding and decoding by prefix-sharing trie traversal.

For a byte-pair encoding the encoding of a prefix ends in exactly one token, and dropping that token leaves the
encoding of the shorter prefix. So the state of a prefix is its last token alone: it is the one
suffix token t of the prefix for which (last token of the rest, t) stays apart when both are merged
anew. The distinct words of a batch are put in order, which is the depth-first order of their
trie; the states along the path to the previous word are kept, so each shared prefix is
computed once. The last character of a word carries the end-of-word mark and is a symbol of its own.

Edge cases: a null text is the empty text: no ids, empty decoded text. Texts of any length are encoded
whole. Special tokens written out in a text give their ids, as in the tokenizers library. Repeated rows give repeated
results; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import gc
import hashlib
import json
import unicodedata
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from sparkcover.runtime import KEPT, trim

#: Entries kept per Python worker, some 200 MB in all; beyond it a cache is emptied, which bounds memory and changes no result.
CACHE = 100_000


def byte_letters() -> list[str]:
    """The printable character that stands for each byte: visible Latin-1 as it is, the rest from U+0100 on."""
    visible = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    out, spare = [], 0x100
    for b in range(256):
        if b in visible:
            out.append(chr(b))
        else:
            out.append(chr(spare))
            spare += 1
    return out


class TrieBpe:
    """Encoder for a word-end BPE vocabulary file of the tokenizers library."""

    def __init__(self, content: str):
        spec = json.loads(content)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.mark: str = model["end_of_word_suffix"] or ""
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        made = [self.vocab[a + b] for a, b in pairs]
        if any(x >= y for x, y in zip(made, made[1:])):
            raise ValueError("the vocabulary must number its merged tokens in order of their merges")
        merged = set(made)
        added = {t["id"] for t in spec["added_tokens"]}
        if made and max((i for i in self.vocab.values() if i not in added and i not in merged), default=-1) >= made[0]:
            raise ValueError("the vocabulary must number its symbols below its merged tokens")
        self.joined = {(self.vocab[a], self.vocab[b]): t for (a, b), t in zip(pairs, made)}
        self.head = {t: self.vocab[a] for (a, _), t in zip(pairs, made)}
        self.tail = {t: self.vocab[b] for (_, b), t in zip(pairs, made)}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        split = next(p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.words = regex.compile(split["pattern"]["Regex"].replace(r"\s", r"\p{White_Space}"))
        self.blank = regex.compile(r"\p{White_Space}+")
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.letters = dict(enumerate(byte_letters()))
        # tokens by their last symbol, the one before, ...; "" holds a token that starts here
        self.inner: dict = {}
        self.final: dict = {}
        for t, i in self.vocab.items():
            ends = bool(self.mark) and t.endswith(self.mark) and t != self.mark
            node = self.final if ends else self.inner
            for c in reversed(t[: -len(self.mark)] if ends else t):
                node = node.setdefault(c, {})
            node[""] = i
        self.pairs: dict[tuple[int, int], bool] = {}
        self.by_word: dict[str, tuple[str, int, str]] = {}
        self.by_chunk: dict[str, tuple[str, int, str]] = {}
        self.old_chunk: dict[str, tuple[str, int, str]] = {}
        self.rules = Tokenizer.from_str(content)

    # -- do two tokens stay apart when their symbols are merged anew? ------------------------------
    def apart(self, left: int, right: int) -> bool:
        """Undo merges from the latest on; a merge across the boundary must not come before the one undone."""
        first, second, before = left, right, 1 << 60
        joined, head, tail = self.joined, self.head, self.tail
        while joined.get((first, second), before) >= before:
            if first > second:
                if first not in tail:
                    return True
                before, first = first, tail[first]
            else:
                if second not in head:
                    return True
                before, second = second + 1, head[second]
        return False

    # -- trie traversal --------------------------------------------------------------------------
    def last_token(self, path: str, depth: int, states: list, node: dict) -> tuple:
        """State of the prefix path[:depth]: (its last token, state of what stands before that)."""
        pairs, start = self.pairs, depth
        while start:
            start -= 1
            node = node.get(path[start])
            if node is None:
                break
            token = node.get("")
            if token is not None:
                if not start:
                    return token, None
                rest = states[start]
                good = pairs.get((rest[0], token))
                if good is None:
                    good = pairs[rest[0], token] = self.apart(rest[0], token)
                if good:
                    return token, rest
        raise ValueError(f"{path[:depth]!r} has symbols that the vocabulary lacks")

    def learn(self, words: set[str]) -> None:
        """Encode new words (already in byte letters), sharing the work of common prefixes."""
        states: list = [None]
        before = ""
        for word in sorted(words):
            body = len(word) - 1
            share = 0
            top = min(len(before) - 1, body)
            while share < top and before[share] == word[share]:
                share += 1
            del states[share + 1 :]
            for depth in range(share + 1, body + 1):
                states.append(self.last_token(word, depth, states, self.inner))
            state, tokens = self.last_token(word, len(word), states, self.final), []
            while state is not None:
                tokens.append(state[0])
                state = state[1]
            tokens.reverse()
            self.by_word[word] = (" ".join(map(str, tokens)), len(tokens), " ".join([self.names[t] for t in tokens]))
            before = word

    def pretokens(self, chunk: str) -> list[str]:
        if chunk.isascii():
            plain = chunk.lower()
            if plain.isalpha():
                return [plain]
            found = self.words.findall(plain)
            return found if plain.isprintable() else [w.translate(self.letters) for w in found]
        if max(chunk) >= "\u0250":
            # beyond Latin letters, the classes depend on the Unicode version: take the library's own rules
            return [w for w, _ in self.rules.pre_tokenizer.pre_tokenize_str(self.rules.normalizer.normalize_str(chunk))]
        plain = unicodedata.normalize("NFC", chunk).lower()
        found = [plain] if plain.isalpha() else self.words.findall(plain)
        return [w if w.isascii() else w.encode().decode("latin-1").translate(self.letters) for w in found]

    def chunks(self, text: str) -> list[str]:
        """Pieces that hold no white space, or one special token; no pre-token crosses them."""
        parts = self.cut.split(text) if self.cut and "<|" in text else [text]
        out: list[str] = []
        for i, part in enumerate(parts):
            if i % 2:
                out.append(part)
            elif any(c in part for c in "\x1c\x1d\x1e\x1f"):
                out.extend(x for x in self.blank.split(part) if x)
            else:
                out.extend(part.split())
        return out

    def encode_batch(self, texts: list[str]) -> Iterator[tuple[int, str, str]]:
        """(number of ids, decimal ids joined by one space, decoded text) of each text."""
        split = [self.chunks(t) for t in texts]
        if len(self.by_chunk) > CACHE:  # two generations: what is still met moves to the new one
            self.old_chunk, self.by_chunk = self.by_chunk, {}
        for cache in (self.by_word, self.pairs):
            if len(cache) > 2 * CACHE:
                cache.clear()
        new = {c for piece in split for c in piece if c not in self.by_chunk}
        for c in [c for c in new if c in self.old_chunk]:
            self.by_chunk[c] = self.old_chunk[c]
            new.discard(c)
        if new:
            parts = {c: [c] if c in self.special else self.pretokens(c) for c in new}
            self.learn({w for c, ws in parts.items() if c not in self.special for w in ws if w not in self.by_word})
            for c, ws in parts.items():
                if c in self.special:
                    self.by_chunk[c] = (str(self.special[c]), 1, c)
                else:
                    got = [self.by_word[w] for w in ws]
                    self.by_chunk[c] = got[0] if len(got) == 1 else (" ".join([g[0] for g in got]), sum(g[1] for g in got), " ".join([g[2] for g in got]))
        table = self.by_chunk
        for piece in split:
            if piece:
                ids, counts, tokens = zip(*map(table.__getitem__, piece))
                yield sum(counts), " ".join(ids), " ".join(tokens)
            else:
                yield 0, "", ""

    def decode(self, ids: list[int]) -> str:
        """As the library without a decoder: tokens joined by one space."""
        return " ".join(self.names[i] for i in ids if i in self.names)


_LOADED: dict[str, TrieBpe] = {}
KEPT["bpe"] = _LOADED.clear


def loaded(content: str) -> TrieBpe:
    """One encoder per Python worker and vocabulary."""
    key = hashlib.sha256(content.encode()).hexdigest()
    if key not in _LOADED:
        _LOADED.clear()
        _LOADED[key] = TrieBpe(content)
    return _LOADED[key]


def encode(docs: DataFrame, vocabulary: str, text: str = "text", key: str = "doc_id", with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids (decimal, joined by one space) and decoded text; digests of both.

    ``vocabulary`` is the path of a tokenizers JSON file, read by the driver and broadcast (a
    vocabulary's size doesn't depend on the corpus). ``with_ids=False`` leaves out the two texts.
    """
    with open(vocabulary, encoding="utf-8") as f:
        content = docs.sparkSession.sparkContext.broadcast(f.read())
    key_type = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = loaded(content.value)
        gc.disable()  # the caches hold no cycles; walking them again and again takes half of the time
        try:
            yield from coded(coder, batches)
        finally:
            gc.enable()
            trim("bpe")

    def coded(coder: TrieBpe, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                got = list(coder.encode_batch([t or "" for t in part.column(1).to_pylist()]))
                sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
                columns = [part.column(0), pa.array([g[0] for g in got], pa.int64()), pa.array([sha(g[1]) for g in got], pa.string()), pa.array([sha(g[2]) for g in got], pa.string())]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    columns += [pa.array([g[1] for g in got], pa.string()), pa.array([g[2] for g in got], pa.string())]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    schema = f"doc_id {key_type}, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids string, decoded string" if with_ids else "")
    return docs.select(F.col(key).alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, schema)


def decode(encoded: DataFrame, vocabulary: str, ids: str = "ids") -> DataFrame:
    """``encoded`` with a column ``text`` decoded from decimal ids joined by one space."""
    with open(vocabulary, encoding="utf-8") as f:
        content = encoded.sparkSession.sparkContext.broadcast(f.read())

    @F.pandas_udf("string")
    def run(column):
        coder = loaded(content.value)
        return column.fillna("").map(lambda s: coder.decode([int(x) for x in s.split()]))

    return encoded.withColumn("text", run(F.col(ids)))
