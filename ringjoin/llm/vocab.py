"""Places of the public vocabulary files; the name or an absolute path is a parameter everywhere."""

from __future__ import annotations

import os


def find(name: str) -> str:
    if os.path.isabs(name):
        return name
    from ringjoin import _tokenizer_assets

    return _tokenizer_assets.path(name)
