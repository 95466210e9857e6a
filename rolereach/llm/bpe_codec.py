"""Encoding by the token automaton's transitions and decoding by its arc labels.

Defined results: null is encoded as the empty text (no ids); special strings in a
text become their own id, as the library does by default; any id sequence decodes,
bytes that are no UTF-8 becoming the replacement character.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from rolereach.llm.bpe_model import LONG, PIECE, Memo, MergeAutomaton, automaton
from rolereach.llm.common import text_batches


class Codec:
    def __init__(self, model: MergeAutomaton):
        self.model, self.known = model, Memo()

    def encode(self, text: str | None) -> list[int]:
        out: list[int] = []
        for k, part in enumerate(self.model.parts(text or "")):
            if k % 2:
                out.append(self.model.special[part])
                continue
            recent = self.known.new.get
            for piece in PIECE.findall(part):
                ids = recent(piece)
                if ids is None:
                    ids = self.known.get(piece)
                    if ids is None:
                        ids = self.model.piece(piece)
                        if len(piece) < LONG:
                            self.known.put(piece, ids)
                out += ids
        return out

    def decode(self, ids: list[int]) -> str:
        labels = self.model.labels
        return b"".join([labels[i] for i in ids]).decode("utf-8", "replace")


_CODECS: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    if path not in _CODECS:
        _CODECS[path] = Codec(automaton(path))
    return _CODECS[path]


def _map(df: DataFrame, schema: str, of_row, columns: list[str]) -> DataFrame:
    text_batches(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made = [of_row(x) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array([m[k] for m in made], kind) for k, kind in enumerate(of_row.kinds))], names=columns)

    return df.mapInArrow(run, schema)


class _Encode:
    kinds = (pa.list_(pa.int32()),)

    def __init__(self, vocabulary: str):
        self.vocabulary = vocabulary

    def __call__(self, text):
        return (codec(self.vocabulary).encode(text),)


class _Decode(_Encode):
    kinds = (pa.string(),)

    def __call__(self, ids):
        return (codec(self.vocabulary).decode(ids or []),)


class _RoundTrip(_Encode):
    kinds = (pa.int64(), pa.string(), pa.string())

    def __call__(self, text):
        c = codec(self.vocabulary)
        ids = c.encode(text)
        joined = ",".join(map(str, ids)).encode()
        back = c.decode(ids).encode()
        return len(ids), hashlib.sha256(joined).hexdigest(), hashlib.sha256(back).hexdigest()


def encode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The id and ``ids array<int>`` of every document."""
    kind = docs.schema[id_col].dataType.simpleString()
    return _map(docs.select(id_col, text_col), f"`{id_col}` {kind}, ids array<int>", _Encode(vocabulary), [id_col, "ids"])


def decode(encoded: DataFrame, vocabulary: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """The id and ``text`` of every id sequence (null: the empty text)."""
    kind = encoded.schema[id_col].dataType.simpleString()
    return _map(encoded.select(id_col, ids_col), f"`{id_col}` {kind}, text string", _Decode(vocabulary), [id_col, "text"])


def digests(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Token count and digests of the ids and of the text decoded from them; ids never leave the worker."""
    kind = docs.schema[id_col].dataType.simpleString()
    names = [id_col, "n_tokens", "ids_sha256", "decoded_sha256"]
    return _map(docs.select(id_col, text_col), f"`{id_col}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string", _RoundTrip(vocabulary), names)


class _Checked(_Encode):
    kinds = (pa.list_(pa.int32()), pa.int64(), pa.bool_())

    def __call__(self, text):
        c = codec(self.vocabulary)
        ids = c.encode(text)
        return ids, len(ids), c.decode(ids) == (text or "")


def encoded_and_checked(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The id, ``ids``, ``n_tokens`` and ``exact`` (the ids decode to the text) of every document."""
    kind = docs.schema[id_col].dataType.simpleString()
    return _map(docs.select(id_col, text_col), f"`{id_col}` {kind}, ids array<int>, n_tokens long, exact boolean", _Checked(vocabulary), [id_col, "ids", "n_tokens", "exact"])
