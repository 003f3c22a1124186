"""Removal of repeated lines and sentences by hashing of normalised units.

Every text is cut at line ends and sentence ends, and a unit is the shortest run of such pieces with ``UNIT_WORDS`` words,
so units follow one another without gaps, and texts that share a passage fall into step at the first piece of that many
words. A unit is lower-cased for A-Z, its blanks are folded, and it is hashed to 128 bits. Of equal units anywhere in the
corpus the earliest by (doc_id, text hash, offset) stays and all others are repeats. Repeats go where a row of neighbouring
ones holds ``RUN_WORDS`` words: a line or passage that is only a few words long says little about copying, and taking it out
would hurt clean texts. What goes is recorded by its offsets in the original text.

Digests are counted with partial aggregation, so a line that a third of the documents share costs one row a task; what
is joined back are the repeated digests alone, and the join's hot keys can be split.

Defined results. Null texts: stay null, no units. Empty texts: stay empty. Very long texts: whole. Null ids: ranked after
all others. Repeated rows (same id and text): ranked alike and treated alike. Ties within a text: the smaller offset.
Empty table: no rows. Other columns are kept as they are, but for those named as the results, which are replaced.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StructField, StructType

from .common import release, row_key, slices, spill, table

#: Fewest words of a unit, and of neighbouring repeated units that go.
UNIT_WORDS, RUN_WORDS = 6, 20
_CUTS = re.compile(rb"[.!?]+[ \t\r\f\v\n]+|\n")
_LAST = (1 << 63) - 1


def units(text: bytes, unit_words: int = UNIT_WORDS) -> list[tuple[int, int, int, bytes]]:
    """(start, end, words, normalised unit) with byte offsets; a unit takes the blanks or line end that follow it."""
    out, start, held, low = [], 0, [], text.lower()
    at = 0
    for end in [*(m.end() for m in _CUTS.finditer(text)), len(text)]:
        held += low[at:end].split()
        at = end
        if len(held) >= unit_words or (held and end == len(text)):
            out.append((start, end, len(held), b" ".join(held)))
            start, held = end, []
    return out


def runs(repeats: list[tuple[int, int, int]], run_words: int = RUN_WORDS) -> tuple[list[tuple[int, int]], int]:
    """Spans of neighbouring repeated units (start, end, words) that hold ``run_words``, and how many units they are."""
    out, n, row = [], 0, []
    for u in [*sorted(repeats), None]:
        if row and (u is None or u[0] != row[-1][1]):
            if sum(w for _, _, w in row) >= run_words:
                out.append((row[0][0], row[-1][1]))
                n += len(row)
            row = []
        if u is not None:
            row.append(u)
    return out, n


def cut(text: bytes, spans: list[tuple[int, int]]) -> tuple[bytes, list[tuple[int, int]]]:
    """The text without the spans, and the spans in characters."""
    left, kept, at, chars = [], [], 0, 0
    for s, e in spans:
        head = text[at:s]
        left.append(head)
        chars += len(head.decode("utf-8", "surrogatepass"))
        start, chars = chars, chars + len(text[s:e].decode("utf-8", "surrogatepass"))
        kept.append((start, chars))
        at = e
    left.append(text[at:])
    return b"".join(left), kept


def dedup_units(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", unit_words: int = UNIT_WORDS, run_words: int = RUN_WORDS) -> DataFrame:
    """``df`` with its text cleaned, ``n_removed`` (units) and ``removed_spans`` (in characters of the original)."""
    docs = df.drop("n_removed", "removed_spans").withColumn("__key", row_key(id_col, text_col))
    slim = docs.select("__key", F.coalesce(F.col(id_col).cast("long"), F.lit(_LAST)).alias("rank"), F.col(text_col).cast("binary").alias("raw")).where(F.octet_length("raw") > 0)

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, 2, 1 << 20):
                keys, ranks = b.column(0).to_numpy(), b.column(1).to_numpy()
                n, dig, words, start, end = [], [], [], [], []
                for t in b.column(2).to_pylist():
                    found = units(t, unit_words)
                    n.append(len(found))
                    for s, e, w, u in found:
                        dig.append(xxhash.xxh3_128_digest(u))
                        words.append(w)
                        start.append(s)
                        end.append(e)
                both = np.frombuffer(b"".join(dig), np.int64).reshape(-1, 2)
                cols = [both[:, 0], both[:, 1], np.repeat(ranks, n), np.repeat(keys, n), *(np.array(x, np.int32) for x in (start, end, words))]
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in cols], ["d1", "d2", "rank", "key", "start", "end", "words"])
            release()

    found = spill(slim.mapInArrow(digest, "d1 long, d2 long, rank long, key long, start int, end int, words int"), "units")
    first = F.min(F.struct("rank", "key", "start")).alias("first")
    repeated = found.groupBy("d1", "d2").agg(F.count("*").alias("c"), first).where("c > 1").drop("c")
    gone = found.join(repeated, ["d1", "d2"]).where(F.struct("rank", "key", "start") != F.col("first"))
    spans = gone.groupBy(F.col("key").alias("__of")).agg(F.collect_set(F.struct("start", "end", "words")).alias("__spans"))  # no more than the text has units
    joined = docs.join(spans, docs["__key"] == spans["__of"], "left")

    kept = [c for c in df.columns if c not in {"n_removed", "removed_spans"}]
    at = kept.index(text_col)
    span_type = ArrayType(StructType([StructField("start", LongType()), StructField("end", LongType())]))
    schema = StructType([*df.select(*kept).schema.fields, StructField("n_removed", LongType()), StructField("removed_spans", span_type)])
    arrow_span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, at):
                texts, n, where = [], [], []
                for t, found in zip(b.column(at).cast(pa.binary()).to_pylist(), b.column(len(kept)).to_pylist()):
                    spans, many = runs([(x["start"], x["end"], x["words"]) for x in found], run_words) if found else ([], 0)
                    out, chars = cut(t, spans) if spans else (t, [])
                    texts.append(out)
                    n.append(many)
                    where.append([{"start": s, "end": e} for s, e in chars])
                cols = list(b.columns[: len(kept)])
                cols[at] = pa.array(texts, pa.binary()).cast(pa.string())
                yield pa.RecordBatch.from_arrays([*cols, pa.array(n, pa.int64()), pa.array(where, arrow_span)], [*kept, "n_removed", "removed_spans"])
            release()

    return joined.select(*kept, "__spans").mapInArrow(clean, schema)


def op6_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_units(table(spark, sf_dir, "documents").select("doc_id", "text"))


QUERIES = {"op6_line_dedup": op6_dedup}
ORACLES: dict[str, str] = {}
