"""Language ID with a string kernel, Nystroem landmarks and one-versus-rest kernel ridge regression.

A text is the set of its character n-grams of 1 to 3 code points (the blended spectrum), lower-cased and
hashed to ``BITS`` bins; the kernel of two texts is the size of their common set over the root of the
product of their sizes. Landmarks are training documents, the same number for each language. With K
the kernel among landmarks and C that of the training sample with them, ridge regression in the Nystroem
space has the closed solution (C'C + lambda K) a = C'Y. Texts are scored in batches: one matrix product
with the landmarks' sets, one with the solution.

Learning takes a bounded sample: ``SAMPLE`` labelled documents in all, drawn by hash, with equal shares for the
languages; their sets, not their texts, come to the driver. Every text is scored whole.

Edge cases: texts that are null or have no letter get ``und`` and score 0; without learned languages all get
``und``; rows without a language don't teach; repeated rows and null ids keep their rows; an empty table gives an empty
result; only text, language and the id are read, the latter two for learning alone.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.llm.folds import remainder
from sparkcover.runtime import collect_small, trim

BITS = 13
ORDERS = (1, 2, 3)
SAMPLE = 2400
LANDMARKS = 96
RIDGE = 0.05
#: Code points, and texts, scored together: some 20 MB of a Python worker.
BATCH = 1 << 18
ROWS = 128
LETTER = regex.compile(r"\p{L}")
UNKNOWN = "und"


def presence(texts: list[str]) -> np.ndarray:
    """Rows of 0/1 float32: which n-gram bins each text has."""
    out = np.zeros((len(texts), 1 << BITS), np.float32)
    points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    row = np.repeat(np.arange(len(texts), dtype=np.int64) << BITS, lengths)
    flat, h = out.reshape(-1), np.zeros(len(points), np.uint32)
    for n in range(1, max(ORDERS) + 1):
        if len(points) < n:
            break
        # the n-gram that starts at each position, as long as it ends in the same text
        h = (h[: len(points) - n + 1] * np.uint32(0x9E3779B1)) ^ (points[n - 1 :] * np.uint32(0x85EBCA6B))
        if n in ORDERS:
            same = row[: len(h)] == row[n - 1 :]
            bins = ((h ^ np.uint32(n * 0x27D4EB2F)) * np.uint32(0xC2B2AE35)) >> np.uint32(32 - BITS)
            flat[(row[: len(h)] + bins)[same]] = 1
    return out


def by_size(texts: list[str], points: int = BATCH, rows: int = ROWS) -> Iterator[list[int]]:
    """Indexes of consecutive texts that are scored together."""
    part, size = [], 0
    for i, t in enumerate(texts):
        if part and (size + len(t) > points or len(part) >= rows):
            yield part
            part, size = [], 0
        part.append(i)
        size += len(t)
    if part:
        yield part


def kernel(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    scale = np.sqrt(np.outer(np.maximum(a.sum(1), 1), np.maximum(b.sum(1), 1)))
    return (a @ b.T) / scale


def fit(docs: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id", sample: int = SAMPLE, landmarks: int = LANDMARKS) -> dict:
    """The model: languages, the landmarks' packed sets, the solution. Learns from rows of remainder 0 and 2."""
    usable = docs.where((remainder(key) != 1) & F.col(lang).isNotNull() & F.col(text).rlike(r"\p{L}"))
    counts = {r[0]: r[1] for r in usable.groupBy(lang).agg(F.count(F.lit(1))).collect()}  # a row for each language
    if not counts:
        return {"languages": []}
    share = max(2, sample // len(counts))
    order = F.pmod(F.xxhash64(F.lit("landmark"), F.col(key)), F.lit(1 << 30))
    limits = F.create_map(*[x for k, n in counts.items() for x in (F.lit(k), F.lit(int(min(1.0, 1.3 * share / n + 30 / n) * (1 << 30))))])
    drawn = usable.where(order <= F.element_at(limits, F.col(lang))).select(order.alias("o"), F.col(lang).alias("l"), F.col(text).alias("t"))

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trim()
        for b in batches:
            texts = [t.lower() for t in b.column(2).to_pylist()]
            for part in by_size(texts):
                bits = np.packbits(presence([texts[i] for i in part]).astype(bool), axis=1)
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(part)), b.column(1).take(pa.array(part)), pa.array([x.tobytes() for x in bits], pa.binary())], names=["o", "l", "bits"])
        trim()

    got: dict[str, list] = {k: [] for k in counts}
    rows = drawn.mapInArrow(sets, "o long, l string, bits binary").orderBy("o", "l", "bits").limit(2 * sample + 64 * len(counts))
    for r in collect_small(rows):
        if len(got[r["l"]]) < share:
            got[r["l"]].append(np.frombuffer(bytes(r["bits"]), np.uint8))
    languages = sorted(k for k, v in got.items() if v)
    sets_of = {k: np.unpackbits(np.stack(got[k]), axis=1).astype(np.float32) for k in languages}
    each = max(1, landmarks // len(languages))
    marks = np.concatenate([sets_of[k][:each] for k in languages])
    c = np.concatenate([kernel(sets_of[k], marks) for k in languages]).astype(np.float64)
    y = np.concatenate([np.full(len(sets_of[k]), i) for i, k in enumerate(languages)])
    weight = 1.0 / np.bincount(y)[y]
    k = kernel(marks, marks).astype(np.float64)
    left = (c * weight[:, None]).T @ c + RIDGE / len(k) * k + 1e-9 * np.eye(len(k))
    solution = np.linalg.solve(left, (c * weight[:, None]).T @ np.eye(len(languages))[y])
    return {"languages": languages, "marks": np.packbits(marks.astype(bool), axis=1), "solution": solution.astype(np.float32)}


def predict(docs: DataFrame, model: dict, text: str = "text", keep: list[str] | None = None, out: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """The columns ``keep`` with the language and the score, named ``out``; the text alone decides."""
    keep = list(docs.columns) if keep is None else keep
    # a text that is kept is sent once
    once = text in keep and docs.schema[text].dataType.simpleString() == "string"
    at = keep.index(text) if once else len(keep)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trim()
        m = sent.value
        names = m["languages"]
        marks = np.unpackbits(m["marks"], axis=1).astype(np.float32) if names else None
        scaled = np.ascontiguousarray((marks / np.sqrt(np.maximum(marks.sum(1), 1))[:, None]).T) if names else None
        for b in batches:
            texts = [t if t is not None and LETTER.search(t) else None for t in b.column(at).to_pylist()]
            pred, score = [UNKNOWN] * len(texts), np.zeros(len(texts))
            known = [i for i, t in enumerate(texts) if t is not None] if names else []
            lowered = [texts[i].lower() for i in known]
            for part in by_size(lowered):
                p = presence([lowered[i] for i in part])
                size = np.maximum(p.sum(1), 1)
                z = (p @ scaled / np.sqrt(size)[:, None]) @ m["solution"]
                best = z.argmax(1)
                for i, w, s in zip(part, best, np.clip(z[np.arange(len(part)), best], 0, 1)):
                    pred[known[i]], score[known[i]] = names[w], float(s)
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], pa.array(pred, pa.string()), pa.array(score, pa.float64())], names=[*keep, *out])
            texts = known = lowered = None  # not beside the next batch
        trim()

    fields = ", ".join([f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep] + [f"`{out[0]}` string", f"`{out[1]}` double"])
    return docs.select(*keep, *([] if once else [F.col(text).cast("string").alias("__text")])).mapInArrow(run, fields)


def identify(docs: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id") -> DataFrame:
    """doc_id, held_out, lang_pred, score of every document, by a model learned from the same table."""
    model = fit(docs, text, lang, key)
    tagged = docs.select(F.col(key).alias("doc_id"), (remainder(key) == 1).alias("held_out"), F.col(text).alias("text"))
    return predict(tagged, model, keep=["doc_id", "held_out"])
