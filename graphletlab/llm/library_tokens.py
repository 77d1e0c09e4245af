"""Token ids by the tokenizers library, called only for the distinct pieces of many texts.

A column of texts is cut where the tokenizer's own splitting always cuts, so that the ids of the pieces in a row are
those of the whole text: at ASCII white space, where the tokenizer drops white space; or, where a space starts the next
token, before spaces and line feeds with a word behind them. Cutting, numbering distinct pieces and putting ids in a row
are done on whole columns. The distinct pieces go to the tokenizer in one text; their ids are told apart by the
tokens that stand between them. Texts with other white space at a cut, and tokenizers of any other make, are
encoded whole.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Callable
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text that one call encodes, about, and documents at most: the more, the fewer distinct pieces there are for each word.
SLICE_BYTES, SLICE_ROWS = 8 << 20, 8192
#: Distinct pieces whose ids an encoder remembers from call to call, at most: later texts share about half of theirs with earlier ones.
REMEMBERED = 1 << 19
#: Signs that are no part of a token of letters or digits before them; letters and digits that normalisation leaves such.
_SIGNS, _SETTLED = ",.;:!?*#$%&|", "[A-Za-z0-9À-ÖØ-öø-ÿ]$"
#: Pieces of letters alone, in lower case, that normalisation leaves as they are.
_LETTERS = "^ ?[a-zß-öø-ÿ]+$"
#: A sign that is a token of its own between spaces.
_BETWEEN = "|"
#: Other white space than a space or line feed, as widely as any library has it; pieces that have some, or nothing but one of these two, at an end.
_OTHER = r"\x00-\x09\x0b-\x1f\x7f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}"
_ODD = rf"^[{_OTHER}]|^[ \n][ \n{_OTHER}]|[ \n{_OTHER}]$"

Encoded = tuple[np.ndarray, np.ndarray]


def _kind(path: str) -> str:
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    pre, norm, added = spec.get("pre_tokenizer") or {}, spec.get("normalizer"), spec.get("added_tokens", [])
    if spec.get("truncation") or spec.get("padding") or any(a.get("lstrip") or a.get("rstrip") or a.get("single_word") or re.search(r"[\sA-Z,.;:!?*#$%&]", a["content"]) for a in added):
        return "whole"
    if pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and norm is None:
        return "space starts"
    steps = pre.get("pretokenizers", [])
    if steps and steps[0].get("type") == "Split" and steps[0].get("behavior") == "Removed" and steps[0].get("invert") and " " not in steps[0]["pattern"].get("Regex", " ") and [n["type"] for n in (norm or {}).get("normalizers", [])] == ["NFC", "Replace", "Lowercase"]:
        return "space dropped"
    return "whole"


def ragged(parts: np.ndarray, offsets: np.ndarray, which: np.ndarray) -> Encoded:
    """Rows `which` of a ragged array (parts, offsets), one after another, and their offsets."""
    lengths = np.diff(offsets)[which]
    out = np.zeros(len(which) + 1, np.int64)
    np.cumsum(lengths, out=out[1:])
    kind = np.int32 if max(out[-1], len(parts)) < 1 << 31 else np.int64
    at = np.repeat((offsets[:-1][which] - out[:-1]).astype(kind), lengths)
    at += np.arange(out[-1], dtype=kind)
    return parts[at], out


def _strings(data: np.ndarray, offsets: np.ndarray) -> pa.Array:
    """Pieces of the bytes of sound UTF-8, each from its offset to the next one."""
    return pa.LargeStringArray.from_buffers(len(offsets) - 1, pa.py_buffer(np.ascontiguousarray(offsets, np.int64)), pa.py_buffer(data))


def _bytes(strings: pa.Array) -> Encoded:
    """The bytes of a large_string array without nulls, and the offsets of its strings in them."""
    if not len(strings):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, at, data = strings.buffers()
    offsets = np.frombuffer(at, np.int64)[strings.offset : strings.offset + len(strings) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def _numbered(strings: pa.Array) -> tuple[pa.Array, np.ndarray]:
    found = pc.dictionary_encode(strings)
    return found.dictionary, found.indices.to_numpy()


def _cut(data: np.ndarray, offsets: np.ndarray, at: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """Texts cut before the bytes flagged: their pieces, and the number of each text's first one."""
    at[offsets[:-1][offsets[:-1] < len(data)]] = True
    starts = np.flatnonzero(at)
    return _strings(data, np.append(starts, len(data))), np.searchsorted(starts, offsets)


def _signs_apart(pieces: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Distinct pieces and tails, and for each piece the numbers of its body and its tail of signs (which may be empty)."""
    data, offsets = _bytes(pieces)
    body = pc.utf8_rtrim(pieces, _SIGNS)
    ends = offsets[:-1] + pc.binary_length(body).to_numpy()
    settled = pc.match_substring_regex(body, _SETTLED).to_numpy(zero_copy_only=False)
    both = np.empty(2 * len(pieces) + 1, np.int64)
    both[0::2], both[1::2] = offsets, np.where(settled, ends, offsets[1:])
    distinct, numbers = _numbered(_strings(data, both))
    return distinct, numbers.reshape(-1, 2)


@lru_cache(4)
def encoder(path: str) -> Callable[[pa.Array], Encoded]:
    """From a column of texts (null: empty) to their ids without special tokens: all ids in a row (unsigned 32-bit), and where each text's start."""
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    library, kind = Tokenizer.from_file(path), _kind(path)

    def ids_of(text: str) -> np.ndarray:
        return np.array(library.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4")

    def whole(column: pa.Array) -> Encoded:
        parts = [np.array(e.ids, "<u4") for e in library.encode_batch_fast([x or "" for x in column.to_pylist()], add_special_tokens=False)]
        return np.concatenate([*parts, np.zeros(0, "<u4")]), np.concatenate([[0], np.cumsum([len(p) for p in parts], dtype=np.int64)])

    def joined(pieces: pa.Array, before: str, cuts: Callable[[np.ndarray], np.ndarray], skip: int) -> Encoded:
        """ids of pieces encoded as one text with `before` ahead of each: a piece's start `skip` behind its cut."""
        if not len(pieces):
            return np.zeros(0, "<u4"), np.zeros(1, np.int64)
        one = pa.ListArray.from_arrays(pa.array([0, len(pieces)], pa.int32()), pieces)
        ids = ids_of(before + pc.binary_join(one, pa.scalar(before, pa.large_string()))[0].as_py())
        at = np.flatnonzero(cuts(ids))
        if len(at) != len(pieces):
            raise ValueError(f"{len(pieces)} pieces went in, {len(at)} came back")
        kept = np.ones(len(ids), bool)
        if skip:
            kept[at] = False
        offsets = np.append(at, len(ids))
        return ids[kept], offsets - skip * np.arange(len(offsets))

    def by_class(pieces: pa.Array, classes: list[tuple[np.ndarray, Callable[[pa.Array], Encoded]]]) -> Encoded:
        """ids of pieces, each encoded by the class that its flag says."""
        order, parts, lengths = [], [], []
        for flags, encode in classes:
            where = np.flatnonzero(flags)
            ids, at = encode(pieces.take(pa.array(where)))
            order.append(where)
            parts.append(ids)
            lengths.append(np.diff(at))
        back = np.empty(len(pieces), np.int64)
        back[np.concatenate(order)] = np.arange(len(pieces))
        return ragged(np.concatenate(parts), np.concatenate([[0], np.cumsum(np.concatenate(lengths))]), back)

    memory = pa.array([], pa.large_string()), np.zeros(0, "<u4"), np.zeros(1, np.int64)

    def remembered(parts: pa.Array, classes) -> Encoded:
        """ids of distinct parts; only those that no earlier call had are encoded."""
        nonlocal memory
        strings, ids, at = memory
        place = pc.index_in(parts, value_set=strings).fill_null(-1).to_numpy().astype(np.int64)
        unknown = np.flatnonzero(place < 0)
        new = parts.take(pa.array(unknown))
        new_ids, new_at = by_class(new, classes(new))
        place[unknown] = len(strings) + np.arange(len(unknown))
        ids, at = np.concatenate([ids, new_ids]), np.concatenate([at, at[-1] + new_at[1:]])
        if len(at) - 1 <= REMEMBERED:
            memory = pa.concat_arrays([strings, new]), ids, at
        elif len(new) <= REMEMBERED:  # begun anew
            memory = new, new_ids, new_at
        return ragged(ids, at, place)

    def through_distinct(pieces: pa.Array, first: np.ndarray, classes) -> Encoded:
        distinct, index = _numbered(pieces)
        parts, halves = _signs_apart(distinct)
        ids, at = remembered(parts, classes)
        ids, at = ragged(ids, at, halves.reshape(-1))
        ids, at = ragged(ids, at[::2], index)
        return ids, at[first]

    if kind == "space dropped":
        between, end = ids_of(_BETWEEN), json.loads(library.to_str())["model"].get("end_of_word_suffix")
        if len(between) != 1 or not end:
            return whole
        lower = np.arange(256, dtype=np.uint8)  # A-Z only: the library's lower-casing would do the same
        lower[65:91] += 32
        lower[9:14] = 32

        vocabulary = library.get_vocab()
        closes = np.zeros(max(vocabulary.values()) + 1, bool)
        closes[[i for token, i in vocabulary.items() if token.endswith(end)]] = True

        def after_ends(ids: np.ndarray) -> np.ndarray:
            return np.concatenate([[True], closes[ids][:-1]])

        def classes(parts: pa.Array):
            words, alone = (f.to_numpy(zero_copy_only=False) for f in (pc.match_substring_regex(parts, _LETTERS), pc.match_substring(parts, _BETWEEN)))
            return [
                (words, lambda x: joined(x, " ", after_ends, 0)),
                (~words & ~alone, lambda x: joined(x, f" {_BETWEEN} ", lambda ids: ids == between[0], 1)),
                (alone, whole),
            ]

        def encode(column: pa.Array) -> Encoded:
            data, offsets = _bytes(column.cast(pa.large_string()).fill_null(""))
            data = lower[data]
            return through_distinct(*_cut(data, offsets, data == 32), classes)

        return encode

    if kind != "space starts":
        return whole
    vocabulary = library.get_vocab()
    opens = np.zeros(max(vocabulary.values()) + 1, bool)
    opens[[i for token, i in vocabulary.items() if token.startswith("Ġ")]] = True  # how tokens spell a space
    feed = ids_of("\n")
    if len(feed) != 1:
        return whole

    def spaced_or_not(parts: pa.Array):
        spaced, fed = (pc.starts_with(parts, x).to_numpy(zero_copy_only=False) for x in (" ", "\n"))
        empty = pc.binary_length(parts).to_numpy() == 0
        return [
            (spaced, lambda x: joined(x, "", lambda ids: opens[ids], 0)),
            (fed, lambda x: joined(x, "", lambda ids: ids == feed[0], 0)),
            (empty, lambda x: (np.zeros(0, "<u4"), np.zeros(len(x) + 1, np.int64))),
            (~spaced & ~fed & ~empty, lambda x: joined(x, "\n", lambda ids: ids == feed[0], 1)),
        ]

    def encode(column: pa.Array) -> Encoded:
        column = column.cast(pa.large_string()).fill_null("")
        data, offsets = _bytes(column)
        pieces, first = _cut(data, offsets, (data == 32) | (data == 10))
        distinct, index = _numbered(pieces)
        strange = pc.match_substring_regex(distinct, _ODD).to_numpy(zero_copy_only=False)
        if not strange.any():
            return through_distinct(pieces, first, spaced_or_not)
        up_to = np.concatenate([[0], np.cumsum(strange[index])])
        odd = up_to[first[1:]] > up_to[first[:-1]]
        plain = lambda x: encode(x) if len(x) else (np.zeros(0, "<u4"), np.zeros(1, np.int64))
        return by_class(column, [(~odd, plain), (odd, whole)])

    return encode


@lru_cache(4)
def vocabulary_size(path: str) -> int:
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path).get_vocab_size()
