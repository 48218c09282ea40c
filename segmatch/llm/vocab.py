"""Encoders of tokenizers files for short pieces of text.

Files of two well-known forms are read into ranks, with which tiktoken's merge loop gives the same ids in a fraction of
the time: plain byte-level BPE, and BPE whose words end in a suffix. In the second, the suffix is a byte that UTF-8 lacks;
its pairs with each byte are the first merges, as they are the alphabet's second half. Other files are left to tokenizers.
"""

from __future__ import annotations

import json
import os
import unicodedata
from collections.abc import Callable

END = b"\xff"
ENCODING = {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True}


def byte_alphabet() -> dict[str, int]:
    """Characters that stand for bytes in these files: printable ones for themselves, the others from 256 on, in order."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = sorted(set(range(256)).difference(printable))
    return {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(rest)}


def _ranks(model: dict, extra: set[str], suffix: str) -> dict[bytes, int] | None:
    """Token bytes -> id where ids are in the order of the alphabet and of the merges; else None."""
    byte = byte_alphabet()
    vocab = {t: i for t, i in model["vocab"].items() if t not in extra}
    merged = [vocab.get("".join(m if isinstance(m, list) else m.split(" "))) for m in model["merges"]]
    if model["type"] != "BPE" or None in merged or merged != sorted(merged) or min(merged) < len(vocab) - len(merged):
        return None
    cut = len(suffix)
    spell = lambda t: bytes(byte[c] for c in t[:-cut]) + END if suffix and t.endswith(suffix) else bytes(byte[c] for c in t)
    ranks = {spell(t): i for t, i in vocab.items()}
    return ranks if len(ranks) == len(vocab) else None


def plain_encoder(spec: dict) -> Callable[[str], list[int]] | None:
    from segmatch import _tokenizer_assets
    import tiktoken

    if spec["normalizer"] is not None or spec["pre_tokenizer"] != ENCODING | {"use_regex": True} or spec["model"].get("end_of_word_suffix"):
        return None
    ranks = _ranks(spec["model"], {t["content"] for t in spec["added_tokens"]}, "")
    return ranks and tiktoken.Encoding("plain", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary


def word_encoder(spec: dict) -> Callable[[str], list[int]] | None:
    import regex
    import tiktoken

    normal = (spec["normalizer"] or {}).get("normalizers", [])
    split = (spec["pre_tokenizer"] or {}).get("pretokenizers", [])
    known = [n["type"] for n in normal] == ["NFC", "Replace", "Lowercase"] and len(split) == 2 and split[1] == ENCODING | {"use_regex": False}
    suffix = spec["model"].get("end_of_word_suffix")
    if not known or not suffix or split[0].get("behavior") != "Removed" or not split[0].get("invert"):
        return None
    ranks = _ranks(spec["model"], {t["content"] for t in spec["added_tokens"]}, suffix)
    if ranks is None:
        return None
    # The suffix alone is no token; it needs a rank to be a symbol, the last, and is merged at once.
    ranks[END] = max(ranks.values()) + 1
    one = tiktoken.Encoding("words", pat_str=r"[\s\S]", mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece
    find = regex.compile(split[0]["pattern"]["Regex"]).findall

    def encode(text: str) -> list[int]:
        if text.isascii():
            text = text.lower()
            if text.isalpha():
                return one(text.encode() + END)
        else:
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()
        out: list[int] = []
        for w in find(text):
            out += one(w.encode() + END)
        return out

    return encode


def special_ids(path: str) -> dict[str, int]:
    """The added tokens of a tokenizers file that the library finds anywhere in a text as it is."""
    with open(path, encoding="utf-8") as f:
        added = json.load(f)["added_tokens"]
    if any(t["single_word"] or t["lstrip"] or t["rstrip"] or t["normalized"] for t in added):
        raise ValueError("added tokens with conditions aren't supported")
    return {t["content"]: t["id"] for t in added}


def encoder_of(path: str) -> Callable[[str], list[int]]:
    """ids of a text by a tokenizers file, without special tokens; their strings in a text are ordinary text."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    found = plain_encoder(spec) or word_encoder(spec)
    if found:
        return found
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    tok.encode_special_tokens = True
    return lambda t: tok.encode(t, add_special_tokens=False).ids
