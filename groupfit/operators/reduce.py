"""Sums of vectors over the tasks of a barrier stage, which stand at the same step."""

from __future__ import annotations

import os
import socket
import struct

import numpy as np
from pyspark import BarrierTaskContext

#: Seconds that a task waits for the others before it fails, and the stage with it.
PATIENCE = 600


class AllReduce:
    """The first task adds what all tasks send, in the order of their numbers, and sends the sum back to each.

    The stage's own gathering, which takes about a second, is used once, to tell the others where the first task listens and
    by which token it knows them; after that only numbers go over the connections.
    """

    def __init__(self, context: BarrierTaskContext):
        self.rank, infos = context.partitionId(), context.getTaskInfos()
        self.n, self.links = len(infos), []
        server, told = None, ""
        if self.rank == 0:
            server = socket.create_server(("", 0), backlog=self.n)
            server.settimeout(PATIENCE)
            told = f"{infos[0].address.partition(':')[0]}|{server.getsockname()[1]}|{os.urandom(16).hex()}"
        host, port, token = next(m for m in context.allGather(told) if m).split("|")
        if server is None:
            link = socket.create_connection((host, int(port)), PATIENCE)
            link.sendall(bytes.fromhex(token) + struct.pack("<I", self.rank))
            self.links = [link]
            return
        found: dict[int, socket.socket] = {}
        while len(found) < self.n - 1:
            link, _ = server.accept()
            link.settimeout(PATIENCE)
            said = self._exactly(link, 20)
            rank = struct.unpack("<I", said[16:])[0]
            if said[:16] != bytes.fromhex(token) or not 0 < rank < self.n or rank in found:
                link.close()
                continue
            found[rank] = link
        server.close()
        self.links = [found[k] for k in range(1, self.n)]

    @staticmethod
    def _exactly(link: socket.socket, n: int) -> bytes:
        out = bytearray()
        while len(out) < n:
            part = link.recv(min(1 << 20, n - len(out)))
            if not part:
                raise ConnectionError("another task of the stage has ended")
            out += part
        return bytes(out)

    @staticmethod
    def _filled(link: socket.socket, out: np.ndarray) -> np.ndarray:
        """An array, with the bytes that come next: they are copied nowhere else."""
        view, at = memoryview(out).cast("B"), 0
        while at < len(view):
            n = link.recv_into(view[at:])
            if not n:
                raise ConnectionError("another task of the stage has ended")
            at += n
        return out

    def __call__(self, own: np.ndarray, op: np.ufunc = np.add) -> np.ndarray:
        """op over the vectors of all tasks, which have one length."""
        own = np.ascontiguousarray(own, np.float64)
        if self.rank:
            self.links[0].sendall(memoryview(own).cast("B"))
            return self._filled(self.links[0], np.empty_like(own))
        total, other = own.copy(), np.empty_like(own)
        for link in self.links:
            op(total, self._filled(link, other), out=total)
        for link in self.links:
            link.sendall(memoryview(total).cast("B"))
        return total

    def close(self) -> None:
        for link in self.links:
            link.close()
