"""Substring dedup with repeated-phrase automata.

A word is removed where a window of ``WINDOW`` words that covers it also starts somewhere else in the corpus.

1. Candidates. In each window the smallest hash among its ``GRAM``-word grams is its anchor, so equal windows have equal
   anchors; about one gram in 14 is one. Anchors are counted with map-side combine; a window whose anchor stands at one place only
   cannot recur.
2. Confirmation. Windows with recurring anchors are counted by (anchor, window hash), summed per block of documents first. The two
   hashes come from different halves of 128 bits a word, so no single collision makes windows equal. A window met twice is a
   recurring phrase; of the blocks that have it, the smallest holds it, and gives the words: consecutive phrases are joined to passages.
3. Automata. Documents are dealt to blocks of about ``BLOCK_BYTES``. A block gets every passage, from whatever block, that has a
   phrase of its documents. Passages are cut into tiles of half a window, and the tiles are compiled into
   an Aho-Corasick automaton, the shard of that block. All documents are streamed through theirs; hits are extended along
   the passage and compared word by word, and stretches of at least a window are removed. Every window holds a whole tile, so none
   is missed, and passages hold recurring windows only, so nothing else is removed.

The number of blocks follows the input and passages have at most ``PIECE`` windows, so automata and blocks stay bounded; a document is never cut.

Edge cases: null texts have no words; texts shorter than a window lose nothing; repeated rows and ids are texts of their own,
which recur in each other; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.llm.shingles import MIX, finish, runs, split_words
from sparkcover.runtime import drop_scratch, free_shuffles, materialize

WINDOW = 35
GRAM = 8
BLOCK_BYTES = 1 << 21
#: Windows of a passage: a longer stretch is several, which overlap by a window less one word.
PIECE = 256


def word_hashes(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit hashes of each word."""
    both = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, words)), ">u8").astype(np.uint64).reshape(-1, 2)
    return np.ascontiguousarray(both[:, 1]), np.ascontiguousarray(both[:, 0])


def _slide(pick, x: np.ndarray, wide: int) -> np.ndarray:
    """``pick`` (minimum or maximum) over each ``wide`` consecutive values, by doubling."""
    n, size = len(x) - wide + 1, 1
    while 2 * size <= wide:
        x = pick(x[: len(x) - size], x[size:])
        size *= 2
    return pick(x[:n], x[wide - size : wide - size + n])


def anchors(words: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray]:
    """(anchor of each window, anchor at each place that has one): the smallest gram hash of a window."""
    grams = runs(words, gram)
    wide = window - gram + 1
    if len(grams) < wide:
        return grams[:0], grams[:0]
    least = _slide(np.minimum, grams, wide)
    # a gram is the anchor of some window where the largest of its windows' minima is the gram itself
    edge = np.zeros(wide - 1, np.uint64)
    return least, grams[_slide(np.maximum, np.concatenate([edge, least, edge]), wide) == grams]


def letters(hashes: np.ndarray) -> str:
    """One of 256 characters per word from its hash: few, since the automaton looks through the next letters of a node one by one. Unequal words share some, which the comparison of words finds out."""
    return (finish(hashes ^ MIX[0]) & np.uint64(255)).astype(np.uint8).tobytes().decode("latin-1")


def passages(docs: list[list[bytes]], known: np.ndarray, window: int = WINDOW) -> list[tuple[list[bytes], np.ndarray]]:
    """(words, its windows' hashes) of the stretches of ``docs`` that hold the recurring windows ``known`` (sorted), each window once."""
    out: list[tuple[list[bytes], np.ndarray]] = []
    done = np.zeros(len(known), bool)
    for words in docs:
        if len(words) < window or done.all():
            continue
        h = runs(word_hashes(words)[1], window)
        at = np.minimum(np.searchsorted(known, h), len(known) - 1)
        new = np.flatnonzero((known[at] == h) & ~done[at])
        if not len(new):
            continue
        new = np.sort(new[np.unique(at[new], return_index=True)[1]])  # one place for each phrase
        done[at[new]] = True
        edges = np.flatnonzero(np.diff(new) != 1) + 1
        for stretch in np.split(new, edges):
            for i in range(0, len(stretch), PIECE):
                piece = stretch[i : i + PIECE]
                out.append((words[piece[0] : piece[-1] + window], h[piece]))
    return out


def _stretches(same: np.ndarray, least: int) -> list[tuple[int, int]]:
    """(start, end) of the runs of at least ``least`` true values."""
    out, start = [], 0
    for end in [*np.flatnonzero(~same).tolist(), len(same)]:
        if end - start >= least:
            out.append((start, end))
        start = end + 1
    return out


def covered(docs: list[list[bytes]], known: list[list[bytes]], window: int = WINDOW) -> list[np.ndarray | None]:
    """For each document (its words), which words stand in at least ``window`` consecutive words of a passage in ``known``; None if no word does."""
    out: list[np.ndarray | None] = [None] * len(docs)
    tile, machine, places, hashes = (window + 1) // 2, ahocorasick.Automaton(), {}, []
    for p, words in enumerate(known):
        hashes.append(word_hashes(words)[0])
        text = letters(hashes[-1])
        for at in range(0, len(words) - tile + 1, tile):
            places.setdefault(text[at : at + tile], []).append((p, at))
    for phrase, at in places.items():
        machine.add_word(phrase, at)
    if not places:
        return out
    machine.make_automaton()
    for d, words in enumerate(docs):
        if len(words) < window:
            continue
        gone, seen = bytearray(len(words)), set()
        own = word_hashes(words)[0]
        for end, at in machine.iter(letters(own)):
            for p, offset in at:
                shift = end - tile + 1 - offset
                if (p, shift) in seen:
                    continue
                seen.add((p, shift))
                lo, hi = max(0, shift), min(len(words), shift + len(known[p]))
                if hi - lo < window or gone.find(0, lo, hi) < 0:  # another passage has covered them all
                    continue
                alike = own[lo:hi] == hashes[p][lo - shift : hi - shift]
                for s, e in [(0, hi - lo)] if alike.all() else _stretches(alike, window):
                    if gone.find(0, lo + s, lo + e) < 0:
                        continue
                    here, there = words[lo + s : lo + e], known[p][lo - shift + s : lo - shift + e]
                    # hashes find the stretches, words decide
                    for a, b in [(0, e - s)] if here == there else _stretches(np.array([x == y for x, y in zip(here, there)]), window):
                        gone[lo + s + a : lo + s + b] = b"\1" * (b - a)
        out[d] = np.frombuffer(gone, bool) if 1 in gone else None
    return out


def remove_repeats(docs: DataFrame, text: str = "text", key: str = "doc_id", window: int = WINDOW, with_text: bool = True) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and kept text of every document."""
    kind = docs.schema[key].dataType.simpleString()
    docs = docs.select(F.col(key).alias("doc_id"), F.col(text).cast("string").alias("text"))
    total = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    blocks = max(1, -(-total // BLOCK_BYTES))
    docs = docs.withColumn("block", F.pmod(F.xxhash64("doc_id", F.crc32(F.coalesce("text", F.lit("")).cast("binary"))), F.lit(blocks)).cast("int"))
    by_block = docs.groupBy("block")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found: dict[int, list] = {}
            for block, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                _, placed = anchors(word_hashes(split_words(t, False))[0], window)
                if len(placed):
                    found.setdefault(block, []).append(placed)
            for block, parts in found.items():
                values, counts = np.unique(np.concatenate(parts), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(values.view(np.int64)), pa.array(np.full(len(values), block, np.int32)), pa.array(counts.astype(np.int32))], names=["anchor", "block", "n"])

    standing = materialize(docs.select("block", "text").mapInArrow(scan, "anchor long, block int, n int"), "anchors")
    several = materialize(standing.groupBy(F.col("anchor").alias("a")).agg(F.sum("n").alias("total")).where("total > 1").select("a"), "recurring-anchors")
    routed = materialize(standing.join(several, F.col("anchor") == F.col("a")).select("block", "anchor").distinct(), "routed-anchors")
    drop_scratch(standing, several)
    free_shuffles(docs.sparkSession)

    def count(texts: pd.DataFrame, marks: pd.DataFrame) -> pd.DataFrame:
        known = np.sort(marks.anchor.to_numpy(np.int64).view(np.uint64)) if len(marks) else np.zeros(0, np.uint64)
        names, hashes = [], []
        if len(known):
            for t in texts.text:
                low, high = word_hashes(split_words(t, False))
                name, _ = anchors(low, window)
                if len(name):
                    place = np.minimum(np.searchsorted(known, name), len(known) - 1)
                    hit = known[place] == name
                    names.append(name[hit])
                    hashes.append(runs(high, window)[hit])
        if not names:
            return pd.DataFrame({"anchor": np.zeros(0, np.int64), "phrase": np.zeros(0, np.int64), "block": np.zeros(0, np.int32), "n": np.zeros(0, np.int32)})
        name, phrase = np.concatenate(names), np.concatenate(hashes)
        order = np.lexsort((name, phrase))
        name, phrase = name[order], phrase[order]
        start = np.flatnonzero(np.concatenate([[True], (phrase[1:] != phrase[:-1]) | (name[1:] != name[:-1])])) if len(name) else np.zeros(0, np.int64)
        n = np.diff(np.append(start, len(name)))
        return pd.DataFrame({"anchor": name[start].view(np.int64), "phrase": phrase[start].view(np.int64), "block": np.full(len(start), texts.block.iloc[0], np.int32), "n": n.astype(np.int32)})

    met = materialize(by_block.cogroup(routed.groupBy("block")).applyInPandas(count, "anchor long, phrase long, block int, n int"), "windows")
    drop_scratch(routed)
    free_shuffles(docs.sparkSession)
    confirmed = met.groupBy("anchor", "phrase").agg(F.sum("n").alias("total"), F.min("block").alias("block")).where("total > 1").select("block", "phrase")
    confirmed = materialize(confirmed, "confirmed")
    free_shuffles(docs.sparkSession)

    def cut(texts: pd.DataFrame, marks: pd.DataFrame) -> pd.DataFrame:
        known = np.unique(marks.phrase.to_numpy(np.int64).view(np.uint64)) if len(marks) else np.zeros(0, np.uint64)
        made = passages([split_words(t, False) for t in texts.text], known, window) if len(known) and len(texts) else []
        first = int(marks.block.iloc[0]) << 32 if made else 0
        return pd.DataFrame({"passage": np.arange(len(made), dtype=np.int64) + first, "words": [b" ".join(w) for w, _ in made], "phrases": [h.view(np.int64) for _, h in made]})

    known = materialize(by_block.cogroup(confirmed.groupBy("block")).applyInPandas(cut, "passage long, words binary, phrases array<long>"), "passages")
    drop_scratch(confirmed)
    free_shuffles(docs.sparkSession)
    # a phrase is in one passage, and has a row for each block that has it
    routes = met.select("phrase", "block").join(known.select("passage", F.explode("phrases").alias("phrase")), "phrase").select("block", "passage").distinct()
    routes = materialize(routes, "routes")
    drop_scratch(met)
    free_shuffles(docs.sparkSession)
    sent = materialize(routes.join(known.select("passage", "words"), "passage").select("block", "words"), "sent")
    drop_scratch(routes, known)
    free_shuffles(docs.sparkSession)

    def strip(texts: pd.DataFrame, marks: pd.DataFrame) -> pd.DataFrame:
        split = [split_words(t, False) for t in texts.text]
        rows = []
        for i, words, mask in zip(texts.doc_id, split, covered(split, [bytes(w).split(b" ") for w in marks.words], window)):
            n, kept = len(words), words if mask is None else [w for w, m in zip(words, mask) if not m]
            joined = b" ".join(kept)
            rows.append((i, n, n - len(kept), hashlib.sha256(joined).hexdigest(), joined.decode("utf-8", "surrogatepass") if with_text else ""))
        return pd.DataFrame(rows, columns=["doc_id", "n_words", "n_removed", "kept_sha256", "kept_text"])

    out = by_block.cogroup(sent.groupBy("block")).applyInPandas(strip, f"doc_id {kind}, n_words long, n_removed long, kept_sha256 string, kept_text string")
    return out if with_text else out.drop("kept_text")
