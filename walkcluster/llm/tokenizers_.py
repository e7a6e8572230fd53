"""Token ids by vocabulary files of public tokenizers, with per-worker piece caches."""

from __future__ import annotations

import base64
from pathlib import Path

from walkcluster.llm._vec import PieceEncoder

_encoders: dict[tuple, PieceEncoder] = {}


def byte_letters() -> dict[int, str]:
    """The letter by which byte-level vocabulary files of this kind write each byte."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}


def vocabulary_path(name: str) -> str:
    """Where the machine at hand keeps a vocabulary file; a full path is kept as it is."""
    if "/" in name:
        return name
    from walkcluster import _tokenizer_assets

    return _tokenizer_assets.path(name)


def json_encoder(name: str, style: str, literal: bool = True) -> PieceEncoder:
    """Ids as the tokenizers library gives them without special tokens.

    style says how the file's pre-tokenizer splits: 'spaces' (a piece keeps one leading space)
    or 'words' (lower case, white space dropped). Every new piece is encoded by the library,
    and texts with unusual characters are encoded by it whole. literal says how a special token's
    string in a text is read: as ordinary text (the use that the files' description shows, so
    that no text can forge an end of document), or else as that token.
    """
    key = (name, style, literal)
    if key not in _encoders:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        t = Tokenizer.from_file(vocabulary_path(name))
        t.encode_special_tokens = literal

        letters, model = byte_letters(), t.model

        def encode(pieces: list[str]) -> list[list[int]]:
            return [[x.id for x in model.tokenize(p.encode("utf-8", "surrogatepass").decode("latin-1").translate(letters))] for p in pieces]

        _encoders[key] = PieceEncoder(encode, lambda text: t.encode(text, add_special_tokens=False).ids, style, () if literal else tuple(x.content for x in t.get_added_tokens_decoder().values()))
    return _encoders[key]


def rank_table(name: str) -> dict[bytes, int]:
    return {base64.b64decode(a): int(b) for a, b in (x.split() for x in Path(vocabulary_path(name)).read_bytes().splitlines() if x)}
