"""Best-fit packing: token pieces into sequences of bounded length, best-fit decreasing on a segment tree.

Documents are tokenised where they are read (Arrow batches, no shuffle of texts); only lengths and checksums move.
Pieces are dealt at random over groups of about ``group_pieces``; each group is packed by best-fit decreasing: pieces
from long to short, each into the open bin with the tightest sufficient room, found by descending a segment tree that
holds, per possible remaining capacity, the number of open bins with that room.  With many short pieces a group wastes
less than one bin, so groups cost at most one sequence per ``group_pieces`` pieces over packing everything at once.

Defined results: null text is the empty text (one piece that holds only the end id); only documents longer than
``capacity`` are cut, the first piece taking what whole pieces leave over; repeated rows are packed as often as they
occur; empty input gives empty output; other columns than the id and text are ignored.
"""

from __future__ import annotations

import base64
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged

_encoders: dict[str, "Encoder"] = {}


class Encoder:
    """Ids that ``tokenizers`` gives for a whole text (without added begin or end marks), as unsigned little-endian 32-bit bytes.

    A text that holds the string of an added token goes through the tokenizer itself, which gives that token's own id.
    Any other text of a byte-level tokenizer without normaliser has the same ids under the rank file of the same
    vocabulary, whose encoder is about five times as fast; it is used where that file lies beside the tokenizer file.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        slow = Tokenizer.from_file(path)
        added = [t.content for t in slow.get_added_tokens_decoder().values()]
        whole = lambda text: slow.encode(text, add_special_tokens=False).ids
        fast = self._ranked(path) if slow.normalizer is None else None
        self.encode = (lambda text: whole(text) if any(a in text for a in added) else fast(text)) if fast else whole

    @staticmethod
    def _ranked(path: str):
        try:
            from featlab import _tokenizer_assets
            import tiktoken

            with open(path.removesuffix(".json") + ".tiktoken", "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        except (ImportError, OSError):  # no such file or library here: the tokenizer encodes everything
            return None
        return tiktoken.Encoding("bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    def __call__(self, text: str) -> bytes:
        return array("I", self.encode(text)).tobytes()


def encoder(path: str) -> Encoder:
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def pieces(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """One row per piece: id, ``piece, start, length, ids_crc32`` (and ``ids`` as an array where asked for)."""
    kind = docs.schema[id_col].dataType.simpleString()
    end = np.asarray([end_id], "<u4").tobytes()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer)
        for batch in batches:
            rows: list[list] = [[], [], [], [], [], []]
            for key, body in zip(batch.column(0), batch.column(1), strict=True):
                ids = encode(body.as_py() or "") + end
                n = len(ids) // 4
                first = n % capacity or min(n, capacity)
                edges = [0, *range(first, n + 1, capacity)] if n > capacity else [0, n]
                for i in range(len(edges) - 1):
                    own = ids[4 * edges[i] : 4 * edges[i + 1]]
                    for column, value in zip(rows, (key, i, edges[i], edges[i + 1] - edges[i], zlib.crc32(own), np.frombuffer(own, "<u4") if with_ids else None), strict=True):
                        column.append(value)
            keys = pa.array([k.as_py() for k in rows[0]], batch.column(0).type)
            out = [keys, pa.array(rows[1], pa.int32()), pa.array(rows[2], pa.int64()), pa.array(rows[3], pa.int64()), pa.array(rows[4], pa.int64())]
            names = [id_col, "piece", "start", "length", "ids_crc32"]
            if with_ids:
                out.append(pa.array([x.astype("i8") for x in rows[5]], pa.list_(pa.int64())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(out, names)

    schema = f"`{id_col}` {kind}, piece int, start bigint, length bigint, ids_crc32 bigint" + (", ids array<bigint>" if with_ids else "")
    return docs.select(id_col, text).mapInArrow(cut, schema)


class RoomTree:
    """A segment tree over remaining capacities 0..capacity: counts of open bins, and the tightest room of at least ``need``."""

    def __init__(self, capacity: int):
        self.size = 1 << capacity.bit_length()
        self.count = [0] * (2 * self.size)

    def add(self, room: int, by: int) -> None:
        i, count = room + self.size, self.count
        while i:
            count[i] += by
            i >>= 1

    def tightest(self, need: int) -> int:
        """Smallest room >= need with an open bin, or -1: climb to the first right-hand subtree with a bin, then descend."""
        i, count = need + self.size, self.count
        if count[i]:
            return need
        while i > 1 and (i & 1 or not count[i + 1]):
            i >>= 1
        if i <= 1:
            return -1
        i += 1
        while i < self.size:
            i = 2 * i if count[2 * i] else 2 * i + 1
        return i - self.size


def best_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin number and offset of each piece; O(log capacity) per piece, ties by position."""
    if len(lengths) and int(lengths.max()) > capacity:
        raise ValueError("a piece is longer than a sequence")
    bins, offsets = np.zeros(len(lengths), "i8"), np.zeros(len(lengths), "i8")
    tree, open_bins, used = RoomTree(capacity), {}, 0
    for k in np.argsort(-lengths, kind="stable").tolist():
        need = int(lengths[k])
        room = tree.tightest(need)
        if room < 0:
            room, number, used = capacity, used, used + 1
        else:
            number = open_bins[room].pop()
            tree.add(room, -1)
        bins[k], offsets[k] = number, capacity - room
        open_bins.setdefault(room - need, []).append(number)
        tree.add(room - need, 1)
    return bins, offsets


def pack(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text: str = "text",
         group_pieces: int = 16_384, seed: int = 11) -> DataFrame:
    """Pieces with ``sequence_id`` and ``offset``.  Groups have bounded size whatever ids or sources dominate: pieces are dealt
    by the hash of id, piece and checksum, and copies of one piece are dealt apart by a row number of their own file split.
    """
    cut = staged(pieces(docs, tokenizer, capacity, end_id, id_col, text), "pieces")
    groups = max(1, -(-cut.count() // group_pieces))
    salt = F.pmod(F.xxhash64(F.lit(seed), id_col, "piece", "ids_crc32", F.monotonically_increasing_id()), F.lit(groups))
    names = cut.columns
    kind = dict(cut.dtypes)

    def packed(t: pa.Table) -> pa.Table:
        order = [(c, "ascending") for c in ("length", id_col, "piece", "ids_crc32")]
        t = t.sort_by(order)
        bins, offsets = best_fit_decreasing(t["length"].to_numpy(), capacity)
        group = t["_group"][0].as_py()
        out = t.select(names)
        return out.append_column("sequence_id", pa.array(bins * groups + group)).append_column("offset", pa.array(offsets))

    schema = ", ".join(f"`{c}` {kind[c]}" for c in names) + ", sequence_id bigint, offset bigint"
    return cut.withColumn("_group", salt.cast("long")).groupBy("_group").applyInArrow(packed, schema)
