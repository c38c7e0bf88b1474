"""Where tasks learn of the largest clique so far, and leave better ones.

Offers carry their members, never the size alone: a task that offers and then dies may be pruned, on its second run, by its own offer, and
the clique must not be lost with it.  All stores only ever rise; a stale read prunes less and is never wrong.
"""

from __future__ import annotations

import json
import socket
import socketserver
import threading
import time

from pyarrow import fs


class NoStore:
    """Every piece starts from nothing: the ablation."""

    def get(self) -> int:
        return 0

    def offer(self, members: list[int]) -> None:
        pass

    def best(self) -> list[int]:
        return []

    def close(self) -> None:
        pass


class FixedStore(NoStore):
    """A size that is known before the stage and does not move in it: what waves and tie searches use."""

    def __init__(self, size: int):
        self.size = size

    def get(self) -> int:
        return self.size


class FileStore:
    """One file per offer in a shared folder, named by size; the value is the largest name.  No rename, no race, any file system or store."""

    def __init__(self, uri: str, keep_seconds: float = 0.5):
        self.uri, self.keep_seconds, self._read, self._size = uri, keep_seconds, 0.0, 0

    def __getstate__(self):
        return {"uri": self.uri, "keep_seconds": self.keep_seconds, "_read": 0.0, "_size": 0}

    def _folder(self) -> tuple[fs.FileSystem, str]:
        system, path = fs.FileSystem.from_uri(self.uri if "://" in self.uri else f"file://{self.uri}")
        system.create_dir(path, recursive=True)
        return system, path

    def _offers(self) -> list[tuple[int, str]]:
        system, path = self._folder()
        found = (f for f in system.get_file_info(fs.FileSelector(path)) if f.base_name.startswith("max-"))
        return sorted((int(f.base_name.split("-")[1]), f.path) for f in found)

    def get(self) -> int:
        if time.monotonic() - self._read > self.keep_seconds:
            self._size = max([self._size, *(n for n, _ in self._offers())])
            self._read = time.monotonic()
        return self._size

    def offer(self, members: list[int]) -> None:
        if len(members) > self.get():
            system, path = self._folder()
            name = f"max-{len(members):06d}-{abs(hash(tuple(sorted(members)))):x}"
            with system.open_output_stream(f"{path}/{name}") as out:
                out.write(json.dumps(sorted(int(v) for v in members)).encode())
            self._size = max(self._size, len(members))

    def best(self) -> list[int]:
        system, _ = self._folder()
        for _, path in reversed(self._offers()):
            try:
                with system.open_input_stream(path) as f:
                    return json.loads(f.read().decode())
            except ValueError:
                continue  # torn by a lost task; the next smaller one is whole
        return []

    def close(self) -> None:
        pass


class _Handler(socketserver.StreamRequestHandler):
    def handle(self):
        for line in self.rfile:
            members = json.loads(line)
            with self.server.lock:
                if len(members) > len(self.server.members):
                    self.server.members = members
                size = len(self.server.members)
            self.wfile.write(f"{size}\n".encode())


class SocketStore:
    """A server thread of the driver that keeps the maximum under a lock, with a file store as its durable copy and as the way out when the
    connection fails."""

    def __init__(self, backup: FileStore, host: str = "127.0.0.1"):
        self.backup = backup
        self.server = socketserver.ThreadingTCPServer((host, 0), _Handler)
        self.server.daemon_threads = True
        self.server.lock, self.server.members = threading.Lock(), []
        self.address = self.server.server_address
        threading.Thread(target=self.server.serve_forever, daemon=True).start()
        self._link = None

    def __getstate__(self):
        return {"backup": self.backup, "address": self.address, "server": None, "_link": None}

    def _ask(self, members: list[int]) -> int | None:
        try:
            if self._link is None:
                self._link = socket.create_connection(self.address, timeout=5).makefile("rwb")
            self._link.write(json.dumps([int(v) for v in members]).encode() + b"\n")
            self._link.flush()
            return int(self._link.readline())
        except (OSError, ValueError):
            self._link = None
            return None

    def get(self) -> int:
        size = self._ask([])
        return self.backup.get() if size is None else size

    def offer(self, members: list[int]) -> None:
        self.backup.offer(members)
        self._ask(sorted(members))

    def best(self) -> list[int]:
        own = self.server.members if self.server else []
        return max(own, self.backup.best(), key=len)

    def close(self) -> None:
        if self.server:
            self.server.shutdown()
            self.server.server_close()
            self.server = None
