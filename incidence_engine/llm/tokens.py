"""Token ids from the public vocabulary files; their path is always a parameter."""

from __future__ import annotations

import base64
from functools import lru_cache

END_OF_DOCUMENT = 1


def vocabulary(name: str = "byte_bpe_50k.tiktoken") -> str:
    from incidence_engine import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _special_strings(path: str) -> list[str]:
    """Strings of the added tokens of a ``.json`` vocabulary."""
    import json

    with open(path, encoding="utf-8") as lines:
        return [token["content"] for token in json.load(lines).get("added_tokens", [])]


@lru_cache(maxsize=4)
def encoder(path: str, specials_as_text: bool = False):
    """A function from text to a list of ids, loaded once in each Python worker.

    ``.json``: the tokenizers library, called with ``add_special_tokens=False``: where a text holds the string of a special token it gets
    that token's id, unless ``specials_as_text``. ``.tiktoken``: the tiktoken library over the same vocabulary as ranks,
    which gives the same ids about four times as fast; a text that holds a special string of the ``.json`` file beside it goes
    through the tokenizers library. Without such a file there are no special strings.
    """
    if path.endswith(".tiktoken"):
        import os

        from incidence_engine import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}
        own = tiktoken.Encoding(
            "own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}
        )
        beside = path.removesuffix(".tiktoken") + ".json"
        if specials_as_text or not os.path.exists(beside):
            return own.encode_ordinary
        specials, plain = _special_strings(beside), own.encode_ordinary

        def encode(text: str) -> list[int]:
            if any(s in text for s in specials):
                return encoder(beside)(text)
            return plain(text)

        return encode
    if path.endswith(".json"):
        from tokenizers import Tokenizer

        loaded = Tokenizer.from_file(path)
        loaded.encode_special_tokens = specials_as_text
        return lambda text: loaded.encode(text, add_special_tokens=False).ids
    if path.endswith(".model"):
        import sentencepiece

        return sentencepiece.SentencePieceProcessor(model_file=path).encode
    raise ValueError(f"no library reads {path}")


@lru_cache(maxsize=4)
def sentence_enders(path: str):
    """A boolean array over ids: True where a token closes a sentence or a line."""
    import numpy as np

    if path.endswith(".tiktoken"):
        with open(path, "rb") as lines:
            spelled = {int(rank): base64.b64decode(token) for token, rank in (line.split() for line in lines if line.strip())}
        marks = np.zeros(max(spelled) + 2, dtype=bool)
        for rank, token in spelled.items():
            marks[rank] = token.rstrip(b"\"')]")[-1:] in (b".", b"!", b"?", b"\n") or b"\n" in token
        return marks
    if path.endswith(".json"):
        from tokenizers import Tokenizer

        loaded = Tokenizer.from_file(path)
        marks = np.zeros(loaded.get_vocab_size() + 1, dtype=bool)
        for token, rank in loaded.get_vocab().items():
            marks[rank] = token.rstrip("\"')]")[-1:] in ".!?Ċ" and token != "" or "Ċ" in token
        return marks
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    marks = np.zeros(model.vocab_size() + 1, dtype=bool)
    for rank in range(model.vocab_size()):
        marks[rank] = model.id_to_piece(rank)[-1:] in (".", "!", "?") or model.id_to_piece(rank) == "<0x0A>"
    return marks
