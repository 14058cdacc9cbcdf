"""Token ids of the byte-level BPE vocabulary.

The ids are those of the ``tokenizers`` file; they are made with the same ranks by ``tiktoken``, which
takes a quarter of the time (a test compares the two over whole tables and odd code points)."""

from __future__ import annotations

import base64
import functools
import os

import numpy as np

#: Spelling of the vocabulary's one special token; in a text it stands for its id, as in the file's own rules.
END = "<|endoftext|>"


@functools.lru_cache(maxsize=2)
def encoder(path: str | None = None):
    from cubemix import _tokenizer_assets
    import tiktoken

    path = path or _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding(
        os.path.basename(path),
        pat_str=_tokenizer_assets.PATTERN,
        mergeable_ranks=ranks,
        special_tokens={END: len(ranks)},
    )


def ids(text: str | None, path: str | None = None) -> np.ndarray:
    return np.asarray(encoder(path).encode_to_numpy(text or "", allowed_special="all"), dtype="<u4")
