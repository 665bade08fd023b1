"""Token ids of a public vocabulary, as little-endian 32-bit bytes.

Where a vocabulary folds case, drops white space and splits words as ``FOLDS`` says, its rules never reach across white space, so texts of plain
Latin letters are tokenised some at a time: they are cut into chunks (no white space inside), distinct chunks into parts as the vocabulary splits them,
and the ids of distinct parts are copied back to where they stand. Cuts, distinct values and copies are Arrow's; only distinct parts are seen one by
one. Any other vocabulary, and any text with other characters or with the spelling of a special token, is encoded whole by the library.
"""

from __future__ import annotations

import json
import os
import re
import unicodedata
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from graphshard.llm.common import remembered
from graphshard.llm.merges import MOST, Merges

WORD_BPE = "word_bpe_49k.json"
# What a vocabulary's file must say for chunks to be independent.
FOLDS = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]}
SPLIT = "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"
SPLITS = {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": SPLIT}, "behavior": "Removed", "invert": True}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]}
#: Anything outside white space, printable ASCII and the composed Latin letters, where folding and white space need care.
_UNSAFE = r"[^\x09-\x0d\x20-\x7e\x{a1}-\x{24f}]|<\|"
#: Remembered parts, about 200 bytes each; a worker gives them back when its partition ends.
PARTS = 150_000
#: Bytes of text that are tokenised together; a longer text is alone.
STEP = 4 << 20


def _parts() -> re.Pattern:
    """``SPLIT`` for folded text of the safe characters, or the line feed that ends a chunk."""
    folded = sorted(set("".join(map(chr, [*range(0x21, 0x7F), *range(0xA1, 0x250)])).lower()))
    letters, digits = ("".join(re.escape(c) for c in folded if unicodedata.category(c)[0] == kind) for kind in "LN")
    return re.compile(SPLIT.replace("[\\p{L}]", f"[{letters}]").replace("[\\p{N}]", f"[{digits}]").replace("\\p{L}\\p{N}", letters + digits) + "|\n")


_PARTS = _parts()


def place(name: str) -> str:
    """A file's path: ``name`` itself when it is one, else where the installed vocabulary package keeps it."""
    if os.path.sep in name:
        return name
    from graphshard import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> str:
    """The letter that byte-level vocabularies write for each byte: itself if it prints, else the next one from 256 on."""
    prints = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    return "".join(chr(b if b in prints else next(rest)) for b in range(256))


class Whole:
    """Every text by the library."""

    def __init__(self, name: str):
        self.name = name

    @cached_property
    def lib(self):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        return Tokenizer.from_file(place(self.name))

    def one(self, text: str) -> bytes:
        return np.asarray(self.lib.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def __call__(self, texts: pa.Array) -> Iterator[bytes]:
        """The ids of each text, in order; a null counts as the empty text."""
        for t in texts:
            yield self.one(t.as_py() or "")


def _strings(a: pa.Array) -> list[str]:
    return a.to_numpy(zero_copy_only=False).tolist()  # several times as fast as to_pylist


def _taken(values: pa.Array, at: pa.Array) -> tuple[np.ndarray, pa.Buffer]:
    """The values at these positions one after the other: where each begins and the last one ends, and their bytes."""
    got = values.take(at)
    _, ends, data = got.buffers()
    return np.frombuffer(ends, np.int64)[: len(got) + 1], data if data is not None else pa.py_buffer(b"")


class Chunked(Whole):
    """The cache keeps what it learns first - the frequent parts come early - and stops growing when full."""

    def __init__(self, name: str, model: dict):
        super().__init__(name)
        self.letters = _byte_letters()
        self.merges = Merges(model["vocab"], model["merges"], self.letters, model["end_of_word_suffix"])
        self.parts: dict[str, bytes] = {"\n": b""}

    def _long(self, part: str) -> bytes:
        spelled = part.encode().decode("latin-1").translate(self.letters)
        return np.array([t.id for t in self.lib.model.tokenize(spelled)], "<u4").tobytes()

    def _known(self, parts: list[str]) -> list[bytes]:
        got = list(map(self.parts.get, parts))
        new = [p for p, ids in zip(parts, got, strict=True) if ids is None]
        short = [p for p in new if len(p) <= MOST]
        learned = dict(zip(short, self.merges(short), strict=True))
        if len(short) < len(new):
            learned |= {p: self._long(p) for p in new if p not in learned}
        for p in new[: max(0, PARTS - len(self.parts))]:
            self.parts[p] = learned[p]
        return [learned[p] if ids is None else ids for p, ids in zip(parts, got, strict=True)]

    def _plain(self, texts: pa.Array) -> Iterator[bytes]:
        """The ids of texts without unsafe characters, at least one text."""
        cut = pc.ascii_split_whitespace(texts)
        chunks = cut.flatten().dictionary_encode()
        lines = "\n".join(_strings(chunks.dictionary)).lower() + "\n"
        parts = pa.array(_PARTS.findall(lines), pa.large_string()).dictionary_encode()
        names = _strings(parts.dictionary)
        ends, ids = _taken(pa.array(self._known(names), pa.large_binary()), parts.indices)
        # A line feed adds no ids: a chunk's ids go from the line feed before it to its own.
        closed = np.flatnonzero(parts.indices.to_numpy() == names.index("\n"))
        ends = np.concatenate([[0], ends[closed]])
        coded = pa.Array.from_buffers(pa.large_binary(), len(closed), [None, pa.py_buffer(ends), ids])
        ends, ids = _taken(coded, chunks.indices)
        bounds = ends[np.concatenate([[0], np.cumsum(cut.value_lengths().to_numpy())])].tolist()
        view = memoryview(ids)
        for a, b in zip(bounds, bounds[1:]):
            yield bytes(view[a:b])

    def __call__(self, texts: pa.Array) -> Iterator[bytes]:
        texts = pc.fill_null(texts, "")
        ends = np.cumsum(pc.binary_length(texts).to_numpy(), dtype=np.int64)
        at = 0
        while at < len(texts):
            upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + STEP, "right")))
            step = texts.slice(at, upto - at)
            plain = pc.invert(pc.match_substring_regex(step, _UNSAFE))
            known = self._plain(step.filter(plain))
            for t, simple in zip(step, plain.to_pylist(), strict=True):
                yield next(known) if simple else self.one(t.as_py())
            at = upto


_ENCODERS: dict[str, Whole] = remembered({})


def encoder(name: str) -> Whole:
    """The encoder of a vocabulary, kept by a worker while its partition lasts."""
    if name not in _ENCODERS:
        with open(place(name), encoding="utf-8") as f:
            said = json.load(f)
        model = said["model"]
        plain = not any(model.get(k) for k in ("dropout", "continuing_subword_prefix", "ignore_merges")) and {x + end for x in _byte_letters() for end in ("", "</w>")} <= set(model["vocab"])
        chunked = said.get("normalizer") == FOLDS and said.get("pre_tokenizer") == SPLITS and model.get("end_of_word_suffix") == "</w>" and plain
        _ENCODERS[name] = Chunked(name, model) if chunked else Whole(name)
    return _ENCODERS[name]
