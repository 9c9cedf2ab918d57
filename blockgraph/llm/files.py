"""Binary files in the shared store, written and read by tasks through pyarrow file systems.

A task writes under a name of its own, and only names that reach the committed index count, so
a repeated or lost attempt leaves an unreferenced file and never a damaged result.
"""

from __future__ import annotations

import uuid
from typing import Any

from pyarrow import fs


def open_output(folder: str, name: str) -> tuple[Any, str]:
    """A new file ``folder/name-<attempt>`` and its URI."""
    uri = f"{folder}/{name}-{uuid.uuid4().hex[:16]}"
    system, path = fs.FileSystem.from_uri(uri)
    system.create_dir(path.rsplit("/", 1)[0], recursive=True)
    return system.open_output_stream(path), uri


def open_input(uri: str) -> Any:
    """Random access to a file."""
    system, path = fs.FileSystem.from_uri(uri)
    return system.open_input_file(path)
