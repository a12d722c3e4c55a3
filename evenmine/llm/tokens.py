"""Byte-level BPE from a tokenizer file, with a fast encoder that gives the same ids."""

from __future__ import annotations

import json
from functools import lru_cache

import tiktoken


def _byte_letters() -> dict[str, int]:
    """The letters by which byte-level vocabularies write bytes: printable ones stand for themselves, the rest follow from U+0100."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table = {chr(b): b for b in plain}
    rest = [b for b in range(256) if b not in set(plain)]
    return table | {chr(256 + i): b for i, b in enumerate(rest)}


@lru_cache(maxsize=2)
def encoder(path: str):
    """A function from text to ids (a sequence of integers), equal to ``tokenizers``' with ``add_special_tokens=False``.

    The merges of such a file are in the order of their ids; where that holds (it is
    checked) ids are ranks and the faster library serves. Otherwise the file's own does.
    """
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    letters = _byte_letters()
    vocab, merges = spec["model"]["vocab"], [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
    extra = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
    plain = all(not (t.get("lstrip") or t.get("rstrip") or t.get("single_word") or t.get("normalized")) for t in spec.get("added_tokens", []))
    pre = spec.get("pre_tokenizer") or {}
    usual = plain and spec.get("normalizer") is None and pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space")
    if usual and all(vocab.get("".join(m)) == 256 + i for i, m in enumerate(merges)):
        from evenmine._tokenizer_assets import PATTERN

        ranks = {bytes(letters[c] for c in k): v for k, v in vocab.items() if k not in extra}
        fast = tiktoken.Encoding("vocabulary", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=extra)
        return lambda text: fast.encode_to_numpy(text, allowed_special="all")
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(path)
    return lambda text: slow.encode(text, add_special_tokens=False).ids
