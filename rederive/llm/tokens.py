"""Token ids of whole texts by the tokenizers library, with each distinct unit of text encoded once per process.

The byte-level pre-tokenizer never joins what stands before a single space to what follows it, if neither side of
that space is white space: a text may be cut there and its parts encoded one by one, each with its leading space.
The ids of a part depend on nothing else, so a table of parts gives the very ids of the whole text.  Texts with any
other arrangement of white space around a space are encoded whole, and so are texts that hold the string of an added
token and all texts of a tokenizer of another make.  A line feed between two characters that aren't white space is a
pre-token of its own, so parts are cut there too.  The parts of all texts of a call are told apart by Arrow, so that
the table is asked once for each distinct one, and their ids are dealt out to the texts by Arrow as well.
"""

from __future__ import annotations

import json
import os
import re
from string import punctuation

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from rederive.llm.common import big_cache, give_back

#: Parts remembered by one process, and those of one more call; when full the table starts anew, which costs time but changes no result.
TABLE = 1_000_000
#: The same where memory is short.  Most parts never come again: only those that do are remembered then, as marks by hash tell.
THRIFTY_TABLE, MARKS = 250_000, 1 << 22

#: Byte-level names of the bytes that aren't named by their own Latin-1 character: 256 up, in ascending order.
_NAMES = {b: 256 + k for k, b in enumerate([*range(0x21), *range(0x7F, 0xA1), 0xAD])}
#: The byte-level names of Latin letters.
_LATIN = {x: x.encode().decode("latin-1").translate(_NAMES) for x in re.findall("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]", "".join(map(chr, range(0x250))))}


class _Whole(Exception):
    """A part that can't be cut off its text."""


class _Parts(dict):
    """part -> ids of it and of what stands before it, a space or a line feed, as bytes; a new part is encoded when it is
    first asked for.  seen: marks of the parts that were asked for, if a part is to be remembered from its second time on."""

    def __init__(self, tokenizer, before: str = " ", raw: list[bytes] | None = None) -> None:
        self.tokenizer, self.model, self.before = tokenizer, tokenizer.model, before
        self.raw = raw or [k.to_bytes(4, "little") for k in range(max(tokenizer.get_vocab().values(), default=0) + 1)]
        self.marks: dict[str, bytes] = {}
        # runs of letters are one pre-token with the space before them; a line feed is one of its own
        self.name, self.head = ("\u0120", b"") if before == " " else ("", self.whole(before))
        self.lines = _Parts(tokenizer, "\n", self.raw) if before == " " else None
        self.seen: bytearray | None = None

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def __missing__(self, x: str) -> bytes:
        if "\n" in x and self.lines is not None:
            lines = x.split("\n")
            if all(lines) and not any(y[0].isspace() or y[-1].isspace() for y in lines):
                # most such parts are seen once: their lines alone are remembered
                return b"".join([self[lines[0]], *map(self.lines.__getitem__, lines[1:])])
        if x.isalpha():
            try:  # one pre-token: the model alone decides
                name = x if x.isascii() else "".join([_LATIN[y] for y in x])
                ids = self.head + b"".join([self.raw[k.id] for k in self.model.tokenize(self.name + name)])
            except KeyError:
                ids = self.whole(self.before + x)
        elif (stem := x.rstrip(punctuation)).isalpha():  # marks behind letters are a pre-token of their own
            mark = x[len(stem) :]
            if mark not in self.marks:
                self.marks[mark] = self.whole(mark)
            ids = self[stem] + self.marks[mark]
        elif not x or x[0].isspace() or x[-1].isspace():
            raise _Whole
        else:
            ids = self.whole(self.before + x)
        if self.seen is None or self.seen[at := hash(x) % MARKS]:
            self[x] = ids
        else:
            self.seen[at] = 1
        return ids

    def joined(self, texts: list[str]) -> list[bytes | None]:
        """The ids of each text's parts, or None if one of them can't be cut off.  Line feeds without white space beside
        them have a space before them, and no other part begins with one.  Each distinct part is asked for once."""
        cut = pc.split_pattern(pa.array(texts, pa.large_string()), " ")
        coded = cut.flatten().dictionary_encode()
        which, distinct = coded.indices.to_numpy(), coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        ids = list(map(self.get, distinct))
        # who remembers parts that come again counts those of one call as well
        again = np.bincount(which, minlength=len(ids)) > 1 if self.seen is not None else None
        odd = np.zeros(len(ids), bool)
        for k in [k for k, x in enumerate(ids) if x is None]:
            x = distinct[k]
            parts, x = (self.lines, x[1:]) if x[:1] == "\n" else (self, x)
            try:
                ids[k] = parts[x]
                if again is not None and again[k]:
                    parts[x]
            except _Whole:
                ids[k], odd[k] = b"", True
        dealt = pa.array(ids, pa.large_binary()).take(coded.indices)
        starts = cut.offsets.to_numpy()
        ends, data = np.frombuffer(dealt.buffers()[1], np.int64)[starts].tolist(), memoryview(dealt.buffers()[2])
        out: list[bytes | None] = [data[lo:hi] for lo, hi in zip(ends[:-1], ends[1:], strict=True)]
        for i in np.unique(np.searchsorted(starts, np.flatnonzero(odd[which]), "right") - 1).tolist() if odd.any() else ():
            out[i] = None
        return out

    def renew(self) -> None:
        self.clear()
        if self.seen is not None and self.seen.count(1) > MARKS // 4:
            self.seen = bytearray(MARKS)


def encoder(path: str, end_id: int | None = 0, thrifty: bool = False):
    """A function from a list of texts (None: empty) to a list of little-endian unsigned 32-bit ids as bytes, each
    with end_id behind it (None: nothing).  thrifty: remember less, for more time and the same ids."""
    cache = big_cache("tokens")
    if ("tokens", path) not in cache:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        t = Tokenizer.from_file(path)
        added = [x.content for x in t.get_added_tokens_decoder().values()]
        make = json.loads(t.to_str())
        pre = make.get("pre_tokenizer") or {}
        known = pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not make.get("normalizer") and make["model"]["type"] == "BPE" and not make["model"].get("ignore_merges")
        cache["tokens", path] = _Parts(t), added, known
    parts, added, known = cache["tokens", path]
    for p in (parts, parts.lines):
        if thrifty != (p.seen is not None):
            p.seen = bytearray(MARKS) if thrifty else None
    table = THRIFTY_TABLE if thrifty else TABLE
    end = b"" if end_id is None else int(end_id).to_bytes(4, "little")

    def encode(texts: list[str | None]) -> list[bytes]:
        out: list[bytes] = [end] * len(texts)
        if len(parts) + len(parts.lines) > table:
            parts.renew()
            parts.lines.renew()
            give_back()
        heads: list[bytes] = []
        rests: dict[int, str] = {}
        for i, text in enumerate(texts):
            if not text:
                continue
            first, space, rest = text.partition(" ")
            if not first or first[-1].isspace() or not space or not known or rest[:1] == "\n" or " \n" in rest or any(x in text for x in added):
                out[i] = parts.whole(text) + end
                continue
            key = first, None
            heads.append(parts.get(key) or parts.setdefault(key, parts.whole(first)))
            if "\n" in rest and not any(not x or x[0].isspace() or x[-1].isspace() for x in rest.split("\n")):
                rest = rest.replace("\n", " \n")
            rests[i] = rest
        if rests:
            for i, head, ids in zip(rests, heads, parts.joined(list(rests.values())), strict=True):
                out[i] = b"".join([head, ids, end]) if ids is not None else parts.whole(texts[i]) + end
        return out

    return encode
