"""Token ids packed into rows of fixed length, best fit decreasing.

Documents are tokenised where they are read.  One longer than a row is cut into pieces that keep its id, where they
start and where the document stands, so that it can be put together again.  Pieces are dealt into groups of about
GROUP_BYTES of text by a hash of where they stand and packed group by group: the number of groups follows from the
table, so rows are the same however many tasks read it, no group grows with the data, and copies don't meet in one.

Defined cases: null and empty texts have no tokens and take no place; very long texts are cut, never shortened;
repeated rows are packed as often as they come; a null doc_id stays null; an empty table gives no rows; only doc_id and
text are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import new_path, places, stored, table

LENGTH = 2048
GROUP_BYTES = 4 << 20
PAD = 0
_encodings: dict = {}


class Capacities:
    """A segment tree over the room left in open rows: the least room that is enough, in logarithmic time."""

    def __init__(self, top: int):
        self.size = 1 << top.bit_length()
        self.tree = [0] * (2 * self.size)  # rows below
        self.rows: list[list[int]] = [[] for _ in range(self.size)]

    def add(self, room: int, row: int) -> None:
        self.rows[room].append(row)
        i = room + self.size
        while i:
            self.tree[i] += 1
            i >>= 1

    def take(self, need: int) -> tuple[int, int] | None:
        """(room, row) with the least room of ``need`` or more; it is taken out."""
        i = need + self.size
        if not self.tree[i]:
            while i > 1 and (i & 1 or not self.tree[i + 1]):
                i >>= 1
            if i <= 1:
                return None
            i += 1
            while i < self.size:
                i = 2 * i if self.tree[2 * i] else 2 * i + 1
        room = i - self.size
        row = self.rows[room].pop()
        while i:
            self.tree[i] -= 1
            i >>= 1
        return room, row


def best_fit_decreasing(lengths: list[int], length: int = LENGTH) -> list[list[int]]:
    """Indexes of the pieces of each row; no length may exceed ``length``."""
    order = sorted(range(len(lengths)), key=lambda i: (-lengths[i], i))
    out: list[list[int]] = []
    open_ = Capacities(length)
    for i in order:
        got = open_.take(lengths[i])
        room, row = got if got else (length, len(out))
        if not got:
            out.append([])
        out[row].append(i)
        if room > lengths[i]:
            open_.add(room - lengths[i], row)
    return out


def vocabulary(path: str | None = None) -> int:
    """One more than the greatest rank in path."""
    from pagesections import _tokenizer_assets

    with open(path or _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        return 1 + max(int(line.split()[1]) for line in f if line.strip())


def tokens(path: str | None = None, pattern: str | None = None):
    """text -> array of ids, of the ranks in path."""
    import base64

    from pagesections import _tokenizer_assets
    import tiktoken

    key = (path or _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), pattern or _tokenizer_assets.PATTERN)
    if key not in _encodings:
        with open(key[0], "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        _encodings[key] = tiktoken.Encoding("own", pat_str=key[1], mergeable_ranks=ranks, special_tokens={})
    e = _encodings[key]
    return lambda text: np.asarray(e.encode_to_numpy(text, disallowed_special=()), np.uint32)


SCHEMA = "pack_id long, n_tokens int, input_ids binary, position_ids binary, cu_seqlens array<int>, doc_ids array<long>, piece_files array<long>, piece_rows array<long>, piece_starts array<long>, id_width int, position_width int"
PIECES = "grp long, _file long, _row long, doc_id long, start long, ids binary"


def width(count: int) -> int:
    """Bytes of an unsigned integer that can be any of 0 to count - 1: 2 or 4."""
    return 2 if count <= 1 << 16 else 4


def packed(docs: DataFrame, length: int = LENGTH, path: str | None = None, pattern: str | None = None, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """One row a packed row: ids and positions as little-endian unsigned integers of id_width and position_width bytes
    padded to ``length``, cumulative lengths of its segments, and of each segment its document, the place of that
    (file, row) and its first token there.  Widths hold for the whole call: they follow from vocabulary and length."""
    docs = stored(docs)
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    groups = max(1, -(-total // group_bytes))

    id_width, position_width = width(vocabulary(path)), width(length)

    def cut(batches):
        encode = tokens(path, pattern)

        def made():
            kinds = [pa.int64()] * 4 + [pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], ["_file", "_row", "doc_id", "start", "ids"])

        for b in batches:
            out, size = [[] for _ in range(5)], 0
            for *place, text in zip(*b.columns):
                ids = encode(text.as_py() or "").astype(f"<u{id_width}")
                file, row, doc = (x.as_py() for x in place)
                for s in range(0, len(ids), length):
                    for c, v in zip(out, (file, row, doc, s, ids[s : s + length].tobytes())):
                        c.append(v)
                size += ids.nbytes
                if size >= group_bytes:
                    yield made()
                    out, size = [[] for _ in range(5)], 0
            yield made()

    def pack(t: pa.Table) -> pa.Table:  # one group
        rows = sorted(zip(*(t[c].to_pylist() for c in ("_file", "_row", "start", "doc_id", "ids"))), key=lambda r: r[:3])
        pieces = [(doc, file, row, start, np.frombuffer(ids, f"<u{id_width}")) for file, row, start, doc, ids in rows]
        return pa.Table.from_batches(_rows(pieces, length, t["grp"][0].as_py(), id_width, position_width))

    rows = places(docs).select("_file", "_row", F.col("row.doc_id").cast("long").alias("doc_id"), F.col("row.text").alias("text"))
    pieces = rows.mapInArrow(cut, PIECES.partition(", ")[2])
    pieces = pieces.select(F.pmod(F.xxhash64("_file", "_row", "start"), F.lit(groups)).alias("grp"), "*")
    return pieces.groupBy("grp").applyInArrow(pack, SCHEMA)


def _rows(pieces: list, length: int, group: int, id_width: int, position_width: int):
    """Batches of the packed rows of one group; their pack_id is the group and a number in it."""
    count = np.arange(length, dtype=f"<u{position_width}")
    rows = best_fit_decreasing([len(x[-1]) for x in pieces], length)
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    long, int_ = pa.int64(), pa.int32()
    kinds = [long, int_, pa.binary(), pa.binary(), pa.list_(int_), *[pa.list_(long)] * 4, int_, int_]
    for s in range(0, len(rows), 512):
        cols = [[] for _ in names]
        for n, row in enumerate(rows[s : s + 512], s):
            ids, pos, cu = np.full(length, PAD, f"<u{id_width}"), np.zeros(length, f"<u{position_width}"), [0]
            for i in row:
                x = pieces[i][-1]
                ids[cu[-1] : cu[-1] + len(x)] = x
                pos[cu[-1] : cu[-1] + len(x)] = count[: len(x)]
                cu.append(cu[-1] + len(x))
            places_ = [[pieces[i][k] for i in row] for k in range(4)]
            for c, v in zip(cols, ((group << 32) + n, cu[-1], ids.tobytes(), pos.tobytes(), cu, *places_, id_width, position_width)):
                c.append(v)
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names)


def write_packed(docs: DataFrame, out: str | None = None, **options) -> str:
    """Writes the packed rows as a Parquet table of id matrices, positions and cumulative lengths; returns its folder."""
    out = out or new_path(docs.sparkSession, "packed")
    packed(docs, **options).write.option("compression", "zstd").parquet(out)
    return out


def read_packed(spark: SparkSession, path: str) -> DataFrame:
    """The rows of such a table; one whose parts don't agree in length is an error."""
    rows = spark.read.schema(SCHEMA).parquet(path)
    whole = (F.octet_length("input_ids") * F.col("position_width") == F.octet_length("position_ids") * F.col("id_width")) & (F.element_at("cu_seqlens", -1) == F.col("n_tokens"))
    return rows.where(F.when(whole, True).otherwise(F.raise_error(F.lit("packed row is damaged")).isNull()))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_packed(spark, write_packed(table(spark, sf_dir, "documents")))
