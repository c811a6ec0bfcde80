"""Packing of tokenised documents into sequences of a fixed length.

Documents are tokenised once; those longer than a sequence give whole sequences and a remainder. Remainders and short
documents are packed by first-fit decreasing: a tournament tree over the bins holds the largest free room below each
node, so the first bin with room is found in log n steps. Pieces are dealt to groups at random, by a hash of where they
lie in the written table and not of what they hold; groups are packed independently, and a group's size does not depend
on the data, not even where ids are missing or one document makes up most of the table.

Defined cases: a null text is empty and is one end token; an empty table packs to nothing; repeated ids are packed
each as a document of its own; columns other than those named are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import freeing, id_in, id_out, materialise, utf8

LENGTH = 1024
END = 0
#: Pieces of a group on average; a group is packed in one task.
GROUP_PIECES = 4096


class TournamentBins:
    """Bins of equal capacity; ``place`` finds the first with room, and opens a new one if there is none."""

    def __init__(self, most: int, capacity: int = LENGTH):
        self.leaves = 1
        while self.leaves < max(1, most):
            self.leaves *= 2
        self.capacity, self.used = capacity, 0
        self.room = [capacity] * (2 * self.leaves)

    def place(self, size: int) -> tuple[int, int]:
        """The bin and the offset in it."""
        room, node = self.room, 1
        while node < self.leaves:
            node *= 2
            if room[node] < size:
                node += 1
        offset = self.capacity - room[node]
        room[node] -= size
        found = node - self.leaves
        self.used = max(self.used, found + 1)
        while node > 1:
            node //= 2
            best = max(room[2 * node], room[2 * node + 1])
            if room[node] == best:
                break
            room[node] = best
        return found, offset


def first_fit_decreasing(sizes: np.ndarray, capacity: int = LENGTH) -> tuple[np.ndarray, np.ndarray, int]:
    """Bin and offset of each piece, and the number of bins. Equal sizes keep their order."""
    bins, where, offset = TournamentBins(len(sizes), capacity), np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
    for i in np.argsort(-sizes, kind="stable"):
        where[i], offset[i] = bins.place(int(sizes[i]))
    return where, offset, bins.used


class Encoder:
    """Token ids of texts under a byte-level vocabulary file of the ``tokenizers`` library.

    The file's merges are ranked by id, so a rank-based engine gives the same ids at four times the speed. Both are
    compared on a few probe texts when the encoder is made (tests compare whole tables), and without agreement the
    library itself encodes. Texts that hold
    one of the file's special tokens always go to the library.
    """

    PROBES = ("Over  the\n\n lazy dog's 12,345 \u00e9l\u00e8ves \u2014 \u4e2d\u6587\t!? \u00df\u00fc ", "a" * 300, "  \r\n x\u00a0y\x00")

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.fast = self.ranked()
        if self.fast and any(self.fast.encode_ordinary(x) != self.slow(x) for x in self.PROBES):
            self.fast = None

    def ranked(self):  # noqa: ANN201
        try:
            from blockvar import _tokenizer_assets
            import tiktoken
        except ImportError:
            return None
        # byte-level files write each byte as a printable character: printable Latin-1 stands for itself, the other
        # bytes follow from U+0100 on in ascending order
        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
        byte_of = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
        ranks = {bytes(byte_of[c] for c in t): i for t, i in self.library.get_vocab(with_added_tokens=False).items() if all(c in byte_of for c in t) and t not in self.special}
        return tiktoken.Encoding("from-file", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def slow(self, text: str) -> list[int]:
        return self.library.encode(text, add_special_tokens=False).ids

    def encode(self, text: str) -> np.ndarray:
        if self.fast is None or any(s in text for s in self.special):
            return np.array(self.slow(text), np.uint32)
        return self.fast.encode_to_numpy(text, disallowed_special=())


def default_vocabulary() -> str:
    from blockvar import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def document_pieces(docs: DataFrame, vocabulary: str | None = None, length: int = LENGTH, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id (``common.NO_ID`` for a null), start, length, ids_crc32, doc_tokens of every piece, before packing, and its ``task`` and number ``nth`` there; pieces break at multiples of ``length``."""

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        encoder, task, nth = Encoder(vocabulary or default_vocabulary()), TaskContext.get().partitionId(), 0
        for frame in frames:
            rows = []
            for i, t in zip(frame["i"], frame["t"], strict=True):
                ids = np.append(encoder.encode(utf8(t).decode("utf-8", "replace")), np.uint32(END)).astype("<u4")
                rows += [(i, a, min(length, len(ids) - a), zlib.crc32(ids[a : a + length].tobytes()), len(ids)) for a in range(0, len(ids), length)]
            yield pd.DataFrame(rows, columns=["doc_id", "start", "length", "ids_crc32", "doc_tokens"]).assign(task=task, nth=np.arange(nth, nth + len(rows)))
            nth += len(rows)

    return docs.select(id_in(doc_id).alias("i"), F.col(f"`{text}`").alias("t")).mapInPandas(freeing(run), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, task int, nth long")


def pack_documents(docs: DataFrame, vocabulary: str | None = None, length: int = LENGTH, group_pieces: int = GROUP_PIECES, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The pieces with ``sequence_id`` and ``offset``. The number of groups follows the number of pieces."""
    pieces = materialise(document_pieces(docs, vocabulary, length, text, doc_id), "packing-pieces")
    groups = max(1, -(-pieces.count() // group_pieces))
    dealt = pieces.withColumn("g", F.pmod(F.xxhash64("task", "nth", F.lit(17)), F.lit(groups)).cast("int"))

    def pack(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["doc_id", "start", "ids_crc32"], kind="stable")
        where, offset, _ = first_fit_decreasing(frame["length"].to_numpy(), length)
        return frame.drop(columns=["g", "task", "nth"]).assign(sequence_id=(int(key[0]) << 32) + where, offset=offset)

    return id_out(dealt.groupBy("g").applyInPandas(pack, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"), "doc_id")


def padded_length(used: int, length: int = LENGTH) -> int:
    """A sequence is padded to ``length`` unless its tokens are a power of two."""
    return used if used > 0 and used & (used - 1) == 0 else length
