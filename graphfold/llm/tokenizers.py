"""Places of the public tokenizers' files; the path is a parameter, the files are never copied."""

from __future__ import annotations


def model_path(name: str = "piece_bpe_32k.model") -> str:
    from graphfold import _tokenizer_assets

    return _tokenizer_assets.path(name)
