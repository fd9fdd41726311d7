"""Files in the shared folder, by whatever scheme its path has."""

from __future__ import annotations

import os
from urllib.parse import urlparse


def open_fs(uri: str) -> tuple[object, str]:
    """(file system, path in it)."""
    from pyarrow import fs

    if urlparse(uri).scheme in ("", "file"):
        return fs.LocalFileSystem(), urlparse(uri).path
    return fs.FileSystem.from_uri(uri)


class NewFile:
    """A file that appears under its name only once it is whole; a task that runs again replaces it."""

    def __init__(self, uri: str):
        self.fs, self.path = open_fs(uri)
        self.part = f"{self.path}.{os.getpid()}-{os.urandom(4).hex()}"
        self.fs.create_dir(os.path.dirname(self.path), recursive=True)
        self.out = self.fs.open_output_stream(self.part)

    def publish(self) -> None:
        self.out.close()
        try:
            self.fs.move(self.part, self.path)
        except OSError:  # some stores don't replace a file that another attempt has left
            self.fs.delete_file(self.path)
            self.fs.move(self.part, self.path)
