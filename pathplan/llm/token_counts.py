"""Token counts of whole texts; huge ones are encoded in overlapping chunks that are spliced where both agree.

A *stable* boundary lies between two characters that stand next to each other in no piece of the vocabulary: no merge
can cross it, so what is left of it is encoded the same whatever follows, and the other way round.  Two chunks are spliced
at a boundary in their overlap that is stable and starts a token in both encodings.  Where the overlap has none, it is
widened, twice as far each time, in the end to the whole chunk, after which the chunk itself grows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, texts

CHUNK_CHARS = 32_768
OVERLAP_CHARS = 128


class SplicingCounter:
    """Counts tokens with the library and one model file."""

    def __init__(self, model_path: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS):
        import sentencepiece

        if not 0 < overlap < chunk:
            raise ValueError("the overlap must be shorter than a chunk")
        self.model = sentencepiece.SentencePieceProcessor(model_file=model_path)
        self.chunk, self.overlap = chunk, overlap
        self.joined: set[str] = set()
        for i in range(self.model.get_piece_size()):
            if not (self.model.is_byte(i) or self.model.is_control(i) or self.model.is_unknown(i)):
                piece = self.model.id_to_piece(i).replace("▁", " ")
                self.joined.update(piece[j : j + 2] for j in range(len(piece) - 1))

    def count_all(self, batch: list[str]) -> list[int]:
        short = [t for t in batch if len(t) <= self.chunk]
        found = iter([len(ids) for ids in self.model.encode(short, return_type="numpy", num_threads=1)] if short else [])
        return [next(found) if len(t) <= self.chunk else self.count_long(t) for t in batch]

    def stable(self, text: str, at: int) -> bool:
        return text[at - 1 : at + 1].replace("▁", " ") not in self.joined

    def _starts(self, text: str, begin: int, end: int) -> np.ndarray:
        """Where each token of a chunk begins, in the text."""
        return np.array([b for _, (b, _) in self._tokens(text[begin:end])], np.int64) + begin

    def _tokens(self, part: str) -> list[tuple[int, tuple[int, int]]]:
        found = self.model.encode(part, return_type="offset_mapping")
        return list(zip(found["ids"], found["offsets"], strict=True))

    def count_long(self, text: str) -> int:
        """Tokens of one text, chunk by chunk.  Memory: two chunks, but for texts without any stable boundary."""
        total, left, begin, end = 0, 0, 0, min(self.chunk, len(text))
        starts = self._starts(text, begin, end)
        while end < len(text):
            overlap = self.overlap
            while True:
                at = max(begin, end - overlap)
                ahead_end = min(at + self.chunk, len(text))
                ahead = self._starts(text, at, ahead_end)
                both = np.intersect1d(starts[(starts > max(at, left)) & (starts < end)], ahead)
                cut = next((p for p in both[::-1].tolist() if self.stable(text, p)), None)
                if cut is not None or at == begin:
                    break
                overlap *= 2
            if cut is None:
                end = min(len(text), end + (end - begin))
                starts = self._starts(text, begin, end)
                continue
            total += int(((starts >= left) & (starts < cut)).sum())
            left, begin, end, starts = cut, at, ahead_end, ahead
        return total + int((starts >= left).sum())


def count_tokens(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 4096, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of every row, without added special tokens.

    A null or empty text has no bytes and no tokens; rows with equal or null ids stay apart; other columns are ignored;
    an empty table gives an empty result."""

    def kernel():
        counter = SplicingCounter(model_path, chunk, overlap)

        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            n = counter.count_all(part.column("text").to_pylist())
            return pa.RecordBatch.from_arrays([part.column("doc_id"), pc.binary_length(part.column("text")).cast(pa.int64()), pa.array(n, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

        return each

    return arrow_map(texts(docs, id_col, text_col), "text", kernel, "doc_id long, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
