"""Token counts of whole texts, computed in Arrow batches that return lengths only."""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from lcroute.llm import bytetext
from lcroute.session import ship_package

BATCH_BYTES = 1 << 20
CHUNK_CHARS = 1 << 14
_LOADED: dict = {}

#: Where a text can be cut, between letters or digits of any script around one space. A
#: vocabulary whose pieces hold the space mark in front only has no token across it. If the
#: encoder puts a mark before every text, that one stands for the space, which the cut drops.
_MARK = "▁"
_PIECE_CUT = re.compile(r"(?<=[^\W_]) (?=[^\W_])")
_PIECE_CUT_KEEPING = re.compile(r"(?<=[^\W_])(?= [^\W_])")
#: The patterns of the byte-level vocabularies never join a word to a space behind it.
_BYTE_CUT = re.compile(r"(?<=[A-Za-z])(?= [A-Za-z])")


def _encoder(name: str, data: bytes):
    """(encode a list of texts to lengths, cutting pattern or None) of one vocabulary."""
    if name in _LOADED:
        return _LOADED[name]
    if name.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_proto=data)
        pieces = (model.id_to_piece(i) for i in range(model.get_piece_size()))
        safe = all(_MARK not in p.lstrip(_MARK) for p in pieces)
        marked = model.encode("a", out_type=str)[0].startswith(_MARK)
        lengths = lambda texts: [len(x) for x in model.encode(texts, num_threads=1)]
        cut = None if not safe else _PIECE_CUT if marked else _PIECE_CUT_KEEPING
    elif name.endswith(".json"):
        from tokenizers import Tokenizer

        model = Tokenizer.from_buffer(data)
        model.no_truncation()
        model.no_padding()
        lengths = lambda texts: [len(x) for x in model.encode_batch(texts, add_special_tokens=False)]
        cut = _BYTE_CUT if b'"ByteLevel"' in data else None
    else:
        raise ValueError(f"unknown kind of vocabulary: {name}")
    _LOADED[name] = (lengths, cut)
    return _LOADED[name]


def chunks(text: str, cut: re.Pattern | None, size: int = CHUNK_CHARS) -> list[str]:
    """Cut a long text at safe boundaries: the tokens of the pieces are the text's tokens. A
    stretch without such a boundary stays whole."""
    if cut is None or len(text) <= size:
        return [text]
    out, at = [], 0
    while len(text) - at > size:
        found = cut.search(text, at + size - 1)
        if not found:
            break
        out.append(text[at : found.start()])
        at = found.end()
    return [*out, text[at:]]


def count_lengths(texts: list[str], name: str, data: bytes) -> list[int]:
    lengths, cut = _encoder(name, data)
    parts = [chunks(t, cut) for t in texts]
    flat = lengths([p for ps in parts for p in ps])
    ends = np.cumsum([0, *map(len, parts)])
    sums = np.concatenate([[0], np.cumsum(flat)])
    return (sums[ends[1:]] - sums[ends[:-1]]).tolist()


def count_tokens(docs: DataFrame, vocabulary: str, limit: int = 4096) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every text under the vocabulary file at the
    given path (.model or .json), without begin, end or other added tokens.

    The file is read on the driver and sent along, so workers need no copy of it. Batches
    are cut to about BATCH_BYTES of text whatever their row count, and a text beyond
    CHUNK_CHARS is encoded in pieces cut where no token can span, so memory doesn't depend
    on the longest text. A null text counts as empty (0 bytes, 0 tokens); null or repeated
    doc_ids and repeated rows pass through, one row each; other columns are ignored.
    """
    ship_package(docs.sparkSession)
    with open(vocabulary, "rb") as f:
        data = f.read()
    name = vocabulary.rsplit("/", 1)[-1]

    def measure(batches):
        for batch in batches:
            for piece in bytetext.slices(batch, "text", BATCH_BYTES):
                texts = piece.column("text").fill_null("")
                n_bytes = pa.compute.binary_length(texts).cast(pa.int64())
                n_tokens = pa.array(count_lengths(texts.to_pylist(), name, data), pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [piece.column("doc_id"), n_bytes, n_tokens, pa.compute.greater(n_tokens, limit)],
                    names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
                )

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return source.mapInArrow(measure, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
