"""Packing (operator 2): first-fit decreasing with a tournament tree, in randomised groups.

Each document becomes token ids plus one end id, cut into pieces of at most ``length`` ids. Pieces are dealt to
groups of about ``group_pieces`` by a hash of their id, content and row, so that null and repeated ids and equal rows
spread as others do; each group is packed alone: its pieces, longest first, go to the first bin with room, which a
tournament tree of bin capacities finds in logarithmic time. A group's size scatters around ``group_pieces`` and does not
grow with the input. The pieces are stored first, with the number of their row in its task, so a lost group is packed
again with the same result.

A null or empty text is one piece that holds the end id alone. Ties are broken by (doc id, start). Repeated rows
are packed as often as they occur. Extra columns are not carried: the pieces refer to documents by id.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator
from functools import lru_cache
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textscan
from .shared import durable

END_ID = 0


@lru_cache(maxsize=2)
def byte_bpe(path: str):
    """Function text -> ids of a byte-level BPE vocabulary: a .json of `tokenizers`, or ranks (.tiktoken).

    A .json with a .tiktoken of the same name beside it is the same vocabulary; the ranks give equal ids faster.
    """
    ranks = Path(path).with_suffix(".tiktoken")
    if ranks.exists():
        from boundq import _tokenizer_assets
        import tiktoken

        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.read_bytes().splitlines())}
        coder = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})
        return lambda text: np.asarray(coder.encode_to_numpy(text, disallowed_special=()), np.uint32)
    from tokenizers import Tokenizer

    coder = Tokenizer.from_file(path)
    coder.encode_special_tokens = True
    return lambda text: np.asarray(coder.encode(text, add_special_tokens=False).ids, np.uint32)


def default_vocabulary() -> str:
    from boundq import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_50k.json"))


class TournamentTree:
    """Room left in each bin; a parent holds the larger of its two children."""

    def __init__(self, bins: int, room: int):
        self.leaves = 1 << max(0, bins - 1).bit_length()
        self.most = [room] * (2 * self.leaves)

    def place(self, size: int) -> int:
        """The first bin with room for ``size``, which it then takes."""
        most, at = self.most, 1
        while at < self.leaves:
            at *= 2
            if most[at] < size:
                at += 1
        most[at] -= size
        found = at - self.leaves
        while at > 1:
            at //= 2
            top = max(most[2 * at], most[2 * at + 1])
            if most[at] == top:
                break
            most[at] = top
        return found


def first_fit_decreasing(sizes: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each size. Sizes come in the order in which ties are placed."""
    order = np.argsort(-sizes, kind="stable")
    bins, offsets, fill = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64), {}
    tree = TournamentTree(len(sizes), length)
    for i in order.tolist():
        size = int(sizes[i])
        b = tree.place(size)
        bins[i], offsets[i] = b, fill.get(b, 0)
        fill[b] = offsets[i] + size
    return bins, offsets


def _pieces(path: str, id_col: str, text_col: str, length: int, with_ids: bool, schema: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, rows = byte_bpe(path), 0
        for batch in batches:
            names = batch.column(batch.schema.get_field_index(id_col))
            texts = textscan.strings(batch, text_col)
            for lo in range(0, batch.num_rows, 512):
                row, start, size, crc, total, place, ids = [], [], [], [], [], [], []
                for i in range(lo, min(lo + 512, batch.num_rows)):
                    got = np.append(encode(texts[i].as_py() or ""), np.uint32(END_ID)).astype("<u4")
                    for at in range(0, len(got), length):
                        part = got[at : at + length].tobytes()
                        row.append(i)
                        start.append(at)
                        size.append(len(part) // 4)
                        crc.append(zlib.crc32(part))
                        total.append(len(got))
                        place.append(rows)
                        if with_ids:
                            ids.append(part)
                    rows += 1
                cols = [names.take(pa.array(row, pa.int64())), pa.array(start), pa.array(size), pa.array(crc), pa.array(total), pa.array(place)]
                cols += [pa.array(ids, pa.binary())] if with_ids else []
                yield pa.RecordBatch.from_arrays([x.cast(f.type) for x, f in zip(cols, schema, strict=True)], schema=schema)

    return run


def _pack(length: int, id_col: str, schema: pa.Schema):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        table = table.sort_by([(id_col, "ascending"), ("start", "ascending"), ("ids_crc32", "ascending"), ("__row", "ascending")])
        bins, offsets = first_fit_decreasing(table["length"].to_numpy(), length)
        added = {"sequence_id": pa.array((int(key[0].as_py()) << 32) + bins), "offset": pa.array(offsets)}
        return pa.table([added[f.name] if f.name in added else table[f.name] for f in schema], schema=schema)

    return run


def pack_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, length: int = 1024, group_pieces: int = 4096, with_ids: bool = False) -> DataFrame:
    """One row per piece: id, start, length, ids_crc32, doc_tokens, sequence_id, offset, and the ids (little-endian binary) if asked for.

    ``vocabulary`` is a file that every executor has.
    """
    from pyspark.sql.pandas.types import to_arrow_schema

    kind = docs.schema[id_col].dataType.simpleString()
    ddl = f"`{id_col}` {kind}, start long, length long, ids_crc32 long, doc_tokens long"
    binary = ", ids binary" * with_ids
    empty = docs.sparkSession.createDataFrame([], f"{ddl}, __row long{binary}")
    pieces = docs.select(id_col, text_col).mapInArrow(_pieces(vocabulary or default_vocabulary(), id_col, text_col, length, with_ids, to_arrow_schema(empty.schema)), empty.schema)
    pieces = durable(pieces, "pieces")
    groups = max(1, -(-pieces.count() // group_pieces))
    out = docs.sparkSession.createDataFrame([], f"{ddl}{binary}, sequence_id long, offset long").schema
    dealt = pieces.withColumn("__group", F.pmod(F.xxhash64(id_col, "start", "ids_crc32", "__row"), F.lit(groups)))
    return dealt.groupBy("__group").applyInArrow(_pack(length, id_col, to_arrow_schema(out)), out)


def assemble(pieces: DataFrame, *, id_col: str = "doc_id") -> DataFrame:
    """Sequences from pieces with ids: sequence_id, ids (array of int), and the document and length of each part."""
    part = F.struct("offset", id_col, "start", "length", "ids")
    parts = F.sort_array(F.collect_list(part))
    joined = F.concat_ws("", F.transform("parts", lambda p: F.hex(p["ids"])))
    return pieces.groupBy("sequence_id").agg(parts.alias("parts")).select("sequence_id", F.unhex(joined).alias("ids"), F.transform("parts", lambda p: F.struct(p[id_col].alias(id_col), p["start"].alias("start"), p["length"].alias("length"))).alias("parts"))


def op2_packing(spark, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 1024 ids."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
