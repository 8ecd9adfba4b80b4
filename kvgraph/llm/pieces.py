"""SentencePiece encoding and decoding with a table of distinct chunks.

A text becomes marked words: each white space turns into the marker U+2581, one more goes in front, and the
text is cut before every run of markers. Where no piece holds a marker after another character, no merge
crosses such a cut, so each distinct marked word is segmented once a task and its ids are joined back by
position. The table is a task's own and bounded; nothing is shuffled, and a lost task is simply run again.
Models with such pieces, other normalisation or other spacing rules are encoded whole instead.

Defined cases: null text counts as empty and gives begin and end alone; any length of text is encoded
whole; rows that repeat are separate rows; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

MARK = "▁"
CHUNK = re.compile(f"{MARK}+[^{MARK}]*")


class ChunkTable:
    """Ids of marked words, each segmented once; forgotten all at once past a bound."""

    def __init__(self, model_path: str, remember: int = 400_000):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as proto

        self.sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
        spec = proto.ModelProto()
        spec.ParseFromString(self.sp.serialized_model_proto())
        norm = spec.normalizer_spec
        crossing = any(MARK in p.piece.lstrip(MARK) for p in spec.pieces)
        plain = norm.add_dummy_prefix and norm.escape_whitespaces and not norm.remove_extra_whitespaces and not norm.precompiled_charsmap
        fixed = any(p.type == 4 for p in spec.pieces)  # user-defined pieces are cut out before anything else
        self.by_chunk = plain and not crossing and not fixed and not spec.trainer_spec.treat_whitespace_as_suffix
        self.lone, self.ends = [self.sp.piece_to_id(MARK)], (self.sp.bos_id(), self.sp.eos_id())
        self.known: dict[str, list[int]] = {}
        self.remember = remember

    def encode(self, text: str) -> list[int]:
        """Ids with begin and end, as the library gives them."""
        if not text or not self.by_chunk:
            return self.sp.encode(text, add_bos=True, add_eos=True)
        chunks = CHUNK.findall(MARK + text.replace(" ", MARK))
        known = self.known
        if len(known) > self.remember:
            known.clear()
        new = [c for c in set(chunks) if c not in known]
        if new:
            # The library puts one marker in front itself; a lone one would count as an empty text.
            known.update(zip(new, self.sp.encode([c[1:] for c in new], num_threads=1), strict=True))
            if MARK in known:
                known[MARK] = self.lone
        out = [self.ends[0]]
        for c in chunks:
            out += known[c]
        out.append(self.ends[1])
        return out

    def decode(self, ids: list[int]) -> str:
        return self.sp.decode(ids)


def coded(model_path: str, keep_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = ChunkTable(model_path)
        for b in batches:
            n, ids_hash, text_hash, lists = [], [], [], []
            for text in b.column(1):
                ids = table.encode(text.as_py() or "")
                packed = np.array(ids, "<u4")
                n.append(len(ids))
                ids_hash.append(hashlib.sha256(packed.tobytes()).hexdigest())
                text_hash.append(hashlib.sha256(table.decode(ids).encode("utf-8")).hexdigest())
                if keep_ids:
                    lists.append(packed.astype(np.int32))
            cols = [b.column(0), pa.array(n, pa.int64()), pa.array(ids_hash, pa.string()), pa.array(text_hash, pa.string())]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if keep_ids:
                cols.append(pa.array(lists, pa.list_(pa.int32())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(cols, names)

    return run


def encode_documents(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 (of the text decoded again), and ids where asked for."""
    rows = docs.selectExpr(f"cast(`{id_col}` as long) as doc_id", f"`{text_col}` as text")
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * keep_ids
    return rows.mapInArrow(coded(model_path, keep_ids), schema)
