"""Token ids of whole texts by a public tokenizer file, encoded once per distinct white-space-free run."""

from __future__ import annotations

import json
import os
import re
from array import array

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

END_ID = 1
_GROUP = 200  # texts looked up at a time
_REMEMBERED = 1_000_000  # runs remembered by a worker
_LONG_RUN = 64  # longer runs are encoded each time
_encoders: dict[int, RunEncoder] = {}


def default_tokenizer() -> str:
    from deltalink import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


# The splitting rules under which texts can be encoded run by run.
_NORMALIZERS = ["NFC", "Replace", "Lowercase"]
_SPLIT = "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"


def splits_at_white_space(rules: dict) -> bool:
    """Whether a tokenizer file drops white space, lowers case and splits as :class:`RunEncoder` supposes."""
    normalizer, splitter = rules.get("normalizer") or {}, rules.get("pre_tokenizer") or {}
    steps, parts = normalizer.get("normalizers", []), splitter.get("pretokenizers", [])
    return (
        [n["type"] for n in steps] == _NORMALIZERS
        and steps[1]["pattern"] == {"Regex": "\\s+"}
        and steps[1]["content"] == " "
        and [n["type"] for n in parts] == ["Split", "ByteLevel"]
        and (parts[0]["pattern"], parts[0]["behavior"], parts[0]["invert"]) == ({"Regex": _SPLIT}, "Removed", True)
        and not parts[1]["add_prefix_space"]
        and not parts[1]["use_regex"]
        and all(t["content"].startswith("<|") for t in rules.get("added_tokens") or [])
        and rules["model"]["type"] == "BPE"
    )


class RunEncoder:
    """Encodes texts as the tokenizers library does.

    Where the file's rules never join across ASCII white space (:func:`splits_at_white_space`), the ids of a
    text are those of its runs without white space, one after another. So each distinct run is encoded once
    and remembered, up to a fixed number of runs; then the memory starts anew. A run of printable ASCII and
    Latin-1 letters is normal already but for its case, so its pieces go to the library's model directly.
    Files with other rules get whole texts.
    """

    def __init__(self, tokenizer_json: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_str(tokenizer_json)
        self.by_runs = splits_at_white_space(json.loads(tokenizer_json))
        self.known: dict[bytes, bytes] = {}
        self.pieces: dict[str, bytes] = {}
        self.plain = re.compile("[!-~À-ÖØ-öø-ÿ]+").fullmatch
        self.split = regex.compile(_SPLIT).findall
        self.tokenize = self.tokenizer.model.tokenize
        as_bytes = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False).pre_tokenize_str
        self.spelling = {c: as_bytes(chr(c))[0][0] for c in range(0xC0, 0x100)}

    def _piece(self, piece: str) -> bytes:
        found = self.pieces.get(piece)
        if found is None:
            spelled = piece if piece.isascii() else piece.translate(self.spelling)
            found = self.pieces[piece] = array("I", [t.id for t in self.tokenize(spelled)]).tobytes()
        return found

    def _encode_runs(self, runs: list[bytes]) -> list[bytes]:
        texts = [r.decode() for r in runs]
        out = [b"".join(map(self._piece, self.split(t.lower()))) if self.plain(t) and "<|" not in t else None for t in texts]
        others = [k for k, ids in enumerate(out) if ids is None]
        found = self.tokenizer.encode_batch_fast([texts[k] for k in others], add_special_tokens=False)
        for k, e in zip(others, found):
            out[k] = array("I", e.ids).tobytes()
        return out

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text, without an end id; null as the empty text."""
        out = []
        if not self.by_runs:
            found = self.tokenizer.encode_batch_fast([t or "" for t in texts], add_special_tokens=False)
            return [array("I", e.ids).tobytes() for e in found]
        for at in range(0, len(texts), _GROUP):
            split = [(t or "").encode().split() for t in texts[at : at + _GROUP]]
            missing = list(set().union(*split).difference(self.known))
            if len(self.known) + len(missing) > _REMEMBERED:
                self.known, self.pieces = {}, {}
                missing = list(set().union(*split))
            long_runs = [r for r in missing if len(r) > _LONG_RUN]
            for part in range(0, len(missing), 10_000):
                runs = missing[part : part + 10_000]
                self.known.update(zip(runs, self._encode_runs(runs)))
            look = self.known.__getitem__
            out += [b"".join(map(look, runs)) for runs in split]
            for r in long_runs:
                del self.known[r]
                for piece in self.split(r.decode().lower()):
                    if len(piece) > _LONG_RUN:
                        self.pieces.pop(piece, None)
        return out


def encoder(tokenizer_json: str) -> RunEncoder:
    """This worker's encoder for the tokenizer."""
    key = hash(tokenizer_json)
    if key not in _encoders:
        _encoders.clear()
        _encoders[key] = RunEncoder(tokenizer_json)
    return _encoders[key]


def shared_tokenizer(spark: SparkSession, path: str | None = None):
    """The tokenizer file as a broadcast string: a few MB whatever the data."""
    with open(path or default_tokenizer(), encoding="utf-8") as f:
        return spark.sparkContext.broadcast(f.read())


def slices(batch: pa.RecordBatch, rows: int = _GROUP):
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


def id_lists(encoded: list[bytes]) -> pa.Array:
    """The ids as an Arrow list column of 32-bit integers."""
    lengths = array("i", [0])
    total = 0
    for e in encoded:
        total += len(e) // 4
        lengths.append(total)
    values = pa.Array.from_buffers(pa.int32(), total, [None, pa.py_buffer(b"".join(encoded))])
    return pa.ListArray.from_arrays(pa.array(lengths, type=pa.int32()), values)


def only(docs: DataFrame, **columns) -> DataFrame:
    """Just the named columns of ``docs``, under fixed names, whatever else it has."""
    return docs.select(*[c.alias(k) for k, c in columns.items()])
