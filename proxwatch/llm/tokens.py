"""Token ids of whole texts by a public word-end BPE vocabulary, at the speed a corpus needs.

The pre-tokenizer never joins characters across a space, so a text's ids are the ids of its
space-parted chunks in a row; chunks repeat, and a bounded table per task keeps theirs. A chunk of
Latin-1 letters, ASCII digits and ASCII signs is split here and merged by a rank-driven byte-pair
core over the same vocabulary; every other chunk goes through the tokenizer itself. Both give
equal ids: each vocabulary entry is made by exactly one merge and encodes to itself, so the
lowest-ranked neighbours are the same pair in either form (checked entry by entry in the tests).
"""

from __future__ import annotations

import array
import json
import re

#: The piece rules of the vocabulary for chunks of this alphabet.
PLAIN = re.compile("[!-&(-~À-ÖØ-öø-ÿ]+")
PIECES = re.compile("[a-zß-öø-ÿ]+|[0-9]|[^a-zß-öø-ÿ0-9]+")
END = b"\xff"  # never a byte of UTF-8: stands for the end of a word
CHUNK = re.compile("[ \n\r\t]+")


def byte_alphabet() -> dict[str, int]:
    """The usual printable stand-ins for bytes: printable Latin-1 for itself, the rest from 256 up."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(own)]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


def ranks(path: str) -> dict[bytes, int]:
    """Vocabulary entries as bytes -> id; ids follow the order of the merges."""
    with open(path, encoding="utf-8") as f:
        vocab = json.load(f)["model"]["vocab"]
    to_byte = byte_alphabet()
    known = {bytes(to_byte[c] for c in t.removesuffix("</w>")) + END * t.endswith("</w>"): i for t, i in vocab.items() if "ÿ" not in t}
    return known | {END: max(vocab.values()) + 1000}


class Encoder:
    """Whole texts to ids, as little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str, keep: int = 300_000):
        import tiktoken
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # their strings in a text are ordinary text
        self.core = tiktoken.Encoding("merges", pat_str=r"\S+", mergeable_ranks=ranks(path), special_tokens={})._core_bpe
        self.known: dict[str, bytes] = {"": b""}
        self.keep = keep

    def _chunk(self, chunk: str) -> bytes:
        if PLAIN.fullmatch(chunk):
            ids: list[int] = []
            for piece in PIECES.findall(chunk.lower()):
                ids += self.core.encode_single_piece(piece.encode() + END)
        else:
            ids = self.tokenizer.encode(chunk, add_special_tokens=False).ids
        return array.array("I", ids).tobytes()

    def __call__(self, text: str | None) -> bytes:
        chunks = CHUNK.split(text or "")
        known = self.known
        try:
            return b"".join([known[c] for c in chunks])
        except KeyError:
            pass
        out = []
        for c in chunks:
            ids = known.get(c)
            if ids is None:
                ids = self._chunk(c)
                if len(c) < 100:
                    known[c] = ids
            out.append(ids)
        if len(known) > self.keep:
            known.clear()
            known[""] = b""
        return b"".join(out)
