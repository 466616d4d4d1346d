"""Best-fit packing of tokenised documents, improved by swap-based local search.

Documents are tokenised where they are read. Only the pieces' numbers are shuffled, to
groups of about ``GROUP`` pieces by a hash of the document; each group is packed on its
own, so the loss against one global packing is below one sequence per group.
"""

from __future__ import annotations

import base64
import json
import zlib
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.llm.common import groups, large_text
from taxalign.session import stage

CAPACITY = 1024
END = 2
#: Pieces packed together in one task; their numbers alone are held, about 100 bytes each.
GROUP = 200_000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"

_ENCODERS: dict = {}


def encoder(name: str):
    """The public byte-level vocabulary ``name`` as an encoder; ids equal those of its json form, added tokens included."""
    if name not in _ENCODERS:
        from taxalign import _tokenizer_assets
        import tiktoken

        with open(_tokenizer_assets.path(name), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        with open(_tokenizer_assets.path(name.rsplit(".", 1)[0] + ".json"), encoding="utf-8") as f:
            added = {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}
        _ENCODERS[name] = tiktoken.Encoding(
            "public", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added
        )
    return _ENCODERS[name]


def pieces(docs: DataFrame, capacity: int = CAPACITY, end: int = END, vocabulary: str = "byte_bpe_50k.tiktoken") -> DataFrame:
    """``doc_id, piece, start, length, ids_crc32`` for the pieces of every document.

    A document is the ids of its text and then ``end``; a null or empty text is ``end``
    alone. Longer ones are cut from behind into pieces of ``capacity``, so only the first
    may be shorter. Repeated rows give repeated pieces.
    """

    def run(batches):
        encode = partial(encoder(vocabulary).encode, allowed_special="all")
        for batch in batches:
            texts = large_text(batch.column("text"))
            ids = batch.column("doc_id").to_pylist()
            for a in range(0, len(ids), 500):
                out: list[tuple] = []
                for doc, text in zip(ids[a : a + 500], texts[a : a + 500].to_pylist(), strict=True):
                    tokens = np.array([*encode(text), end], "<u4")
                    n = len(tokens)
                    cuts = [0, *range(n % capacity or capacity, n + 1, capacity)]
                    out += [
                        (doc, k, s, e - s, zlib.crc32(tokens[s:e].tobytes()))
                        for k, (s, e) in enumerate(zip(cuts, cuts[1:], strict=False))
                    ]
                cols = list(zip(*out, strict=True))
                kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(cols, kinds, strict=True)],
                    ["doc_id", "piece", "start", "length", "ids_crc32"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, PIECES)


def best_fit(lengths: list[int], capacity: int) -> list[list[int]]:
    """Bins of piece numbers: longest first, each into the fullest bin that takes it."""
    room: list[list[int]] = [[] for _ in range(capacity + 1)]
    some = 0  # bit r: a bin with room r exists
    bins: list[list[int]] = []
    for i in sorted(range(len(lengths)), key=lambda i: (-lengths[i], i)):
        size = lengths[i]
        fit = some >> size
        if fit:
            r = size + (fit & -fit).bit_length() - 1
            b = room[r].pop()
            if not room[r]:
                some &= ~(1 << r)
        else:
            r, b = capacity, len(bins)
            bins.append([])
        bins[b].append(i)
        left = r - size
        if left:
            room[left].append(b)
            some |= 1 << left
    return bins


def local_search(bins: list[list[int]], lengths: list[int], capacity: int) -> list[list[int]]:
    """Empty bins by exchanges that raise the sum of squared fills.

    Only underfull bins take part. For a bin, emptiest first, each piece is moved into a fuller
    bin with room, or exchanged there against one or two shorter pieces, so that the fuller bin
    gets fuller; every step raises the squared fill, and a bin whose last piece leaves is gone.
    Stops when the bound (total length over capacity) is met or a pass over all bins changes nothing.
    """
    bound = -(-sum(lengths) // capacity)
    alive = sum(map(bool, bins))
    if alive <= bound:
        return [b for b in bins if b]
    rooms = _Rooms(bins, lengths, capacity)
    changed = True
    while changed and alive > bound:
        changed = False
        for source in sorted(rooms.room, key=lambda b: (-rooms.room[b], b)):
            while source in rooms.room and rooms.give(source):
                changed = True
            alive -= not bins[source]
            if alive <= bound:
                break
    return [b for b in bins if b]


class _Rooms:
    """Underfull bins by their room, with what each could give back for a longer piece.

    Sizes of pieces, and sums of two, are bits of a number per bin, and of one per room that may
    hold more than its bins do until a search finds so. ``tried[s]`` is the room up to which no
    bin takes a piece of size s; it falls when a bin that could take one comes to be.
    """

    def __init__(self, bins: list[list[int]], lengths: list[int], capacity: int):
        self.bins, self.lengths, self.capacity = bins, lengths, capacity
        self.at: list[dict[int, int]] = [{} for _ in range(capacity + 1)]
        self.held = [0] * (capacity + 1)
        self.some = 0
        self.room: dict[int, int] = {}
        self.tried = np.zeros(capacity + 1, np.int64)
        for b, own in enumerate(bins):
            self._put(b, capacity - sum(lengths[i] for i in own))

    def _put(self, b: int, room: int) -> int:
        """Enters a bin unless it is full or empty; the sizes that it could give back."""
        if not room or room == self.capacity:
            return 0
        one = two = 0
        for i in self.bins[b]:
            two |= one << self.lengths[i]
            one |= 1 << self.lengths[i]
        self.at[room][b] = one | two
        self.held[room] |= one | two
        self.some |= 1 << room
        self.room[b] = room
        return one | two

    def _moved(self, b: int, by: int) -> None:
        """Enters a bin anew whose room grew by ``by``."""
        room = self.room.pop(b)
        del self.at[room][b]
        if not self.at[room]:
            self.some &= ~(1 << room)
            self.held[room] = 0
        room += by
        takes = self._put(b, room)
        if b not in self.room:
            return
        # sizes up to the room, and up to the room above what is given back
        takes, done = (takes | 1) << 1, 1
        while done < room:
            step = min(done, room - done)
            takes |= takes << step
            done += step
        raw = (takes & ((2 << self.capacity) - 1)).to_bytes(self.capacity // 8 + 1, "little")
        sizes = np.unpackbits(np.frombuffer(raw, np.uint8), bitorder="little")[: self.capacity + 1].astype(bool)
        np.minimum(self.tried, room - 1, out=self.tried, where=sizes)

    def _find(self, source: int, size: int) -> tuple[int, int] | None:
        """(bin, length it gives back): the fullest bin, no emptier than ``source``, that gets fuller by the piece."""
        most = self.room[source]
        first = int(self.tried[size]) + 1
        left = (self.some & ((2 << most) - 1)) >> first << first
        while left:
            room = (left & -left).bit_length() - 1
            left &= left - 1
            own = self.at[room]
            if size <= room:
                b = next((b for b in own if b != source), None)
                if b is not None:
                    return b, 0
                continue
            window = ((1 << room) - 1) << (size - room)
            if not self.held[room] & window:
                continue
            for b, gives in own.items():
                hit = gives & window
                if hit and b != source:
                    return b, (hit & -hit).bit_length() - 1
            held = 0
            for gives in own.values():
                held |= gives
            self.held[room] = held
        self.tried[size] = max(self.tried[size], most - 1)
        return None

    def _pieces(self, b: int, length: int) -> list[int]:
        """One piece, or else two, of this length."""
        seen: dict[int, int] = {}
        two: list[int] = []
        for i in self.bins[b]:
            if self.lengths[i] == length:
                return [i]
            if not two and length - self.lengths[i] in seen:
                two = [seen[length - self.lengths[i]], i]
            seen[self.lengths[i]] = i
        return two

    def give(self, source: int) -> bool:
        """Moves or exchanges pieces of one bin into fuller ones; true if any was."""
        changed = False
        for i in sorted(self.bins[source], key=lambda i: (-self.lengths[i], i)):
            size = self.lengths[i]
            found = self._find(source, size)
            if found is None:
                continue
            b, back = found
            out = self._pieces(b, back) if back else []
            self.bins[source].remove(i)
            for j in out:
                self.bins[b].remove(j)
            self.bins[b].append(i)
            self.bins[source] += out
            self._moved(b, back - size)
            self._moved(source, size - back)
            changed = True
        return changed


def pack(docs: DataFrame, capacity: int = CAPACITY, end: int = END, vocabulary: str = "byte_bpe_50k.tiktoken", group: int = GROUP):
    """Pieces with ``sequence_id`` and ``offset``; a sequence holds at most ``capacity`` ids without gaps.

    The groups follow from the number of pieces and a hash of the document, so a lost task
    is packed again alike. Ties are broken by document and piece; an empty table gives no rows.
    """
    cut = stage(pieces(docs, capacity, end, vocabulary), "pieces")
    whole = F.col("length") == capacity
    parts = max(1, -(-cut.where(~whole).count() // group))
    dealt = cut.withColumn("part", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(parts)).cast("long"))
    order = ["part", "doc_id", "piece", "ids_crc32", "start", "length"]
    sorted_ = dealt.repartition(parts, "part").sortWithinPartitions(*order)

    def run(batches):
        for table in groups(batches, ["part"]):
            length = table["length"].to_pylist()
            bins = local_search(best_fit(length, capacity), length, capacity)
            sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            for b, own in enumerate(bins):
                at = 0
                for i in own:
                    sequence[i], offset[i] = b, at
                    at += length[i]
            sequence += int(table["part"][0].as_py()) << 40
            made = table.select(["doc_id", "piece", "start", "length", "ids_crc32"])
            made = made.append_column("sequence_id", pa.array(sequence)).append_column("offset", pa.array(offset))
            yield from made.combine_chunks().to_batches(50_000)

    return sorted_.mapInArrow(run, PIECES + ", sequence_id long, offset long")
