"""Exchanges between the tasks of a gang: over their own connections, ring all-reduce in binary chunks and a parameter server; and
messages in the shared folder, for steps that a centre in the driver waits for.

Only addresses go through Spark's barrier messages (each of which takes a second). Bytes are counted where they are sent.
"""

from __future__ import annotations

import contextlib
import select
import socket
import struct
import threading
import time
from collections.abc import Callable

import numpy as np

from modelsweep.functions.learners import Weights
from modelsweep.sources import files

_SIZE = struct.Struct("<Q")


def _send(s: socket.socket, data: bytes) -> int:
    s.sendall(_SIZE.pack(len(data)) + data)
    return len(data) + _SIZE.size


def _read(s: socket.socket, n: int) -> bytes:
    out = bytearray()
    while len(out) < n:
        part = s.recv(min(1 << 20, n - len(out)))
        if not part:
            raise ConnectionError("the other side has gone")
        out += part
    return bytes(out)


def _receive(s: socket.socket) -> bytes:
    return _read(s, _SIZE.unpack(_read(s, _SIZE.size))[0])


def flatten(weights: Weights) -> np.ndarray:
    return np.concatenate([np.ravel(weights[k]) for k in sorted(weights)])


def unflatten(flat: np.ndarray, like: Weights) -> Weights:
    out, at = {}, 0
    for k in sorted(like):
        out[k] = flat[at : at + like[k].size].reshape(like[k].shape)
        at += like[k].size
    return out


def _own_host() -> str:
    """An address of this machine that the others can reach."""
    try:
        return socket.gethostbyname(socket.gethostname())
    except OSError:
        return "127.0.0.1"


class Ring:
    """The members of a gang in a ring: each sends to the next and hears from the one before."""

    def __init__(self, context, team: int, member: int):
        """context: the barrier's; team and member say who this task is. All tasks of the stage have to come here."""
        if len(context.getTaskInfos()) == 1:  # alone, with nobody to hear
            self.size, self.rank, self.sent, self.right, self.left = 1, 0, 0, None, None
            return
        listening = socket.create_server(("", 0))
        said = context.allGather(f"{team},{member},{_own_host()},{listening.getsockname()[1]}")
        mates = sorted((int(m), host, int(port)) for t, m, host, port in (x.split(",") for x in said) if int(t) == team)
        self.size, self.rank = len(mates), [m[0] for m in mates].index(member)
        self.sent, self.right, self.left = 0, None, None
        if self.size > 1:
            _, host, port = mates[(self.rank + 1) % self.size]
            self.right = socket.create_connection((host, port), timeout=600)
            self.left, _ = listening.accept()
            self._ready()
        listening.close()

    def _ready(self) -> None:
        for s in (self.right, self.left):
            s.setblocking(False)
            s.setsockopt(socket.IPPROTO_TCP, socket.TCP_NODELAY, 1)  # else a small chunk may wait until the one before it is acknowledged

    def _swap(self, data: bytes) -> bytes:
        """Send to the right while hearing from the left."""
        out, heard, size = memoryview(_SIZE.pack(len(data)) + data), bytearray(), _SIZE.size
        self.sent += len(out)
        while True:
            if out:
                with contextlib.suppress(BlockingIOError):
                    out = out[self.right.send(out) :]
            with contextlib.suppress(BlockingIOError):
                while len(heard) < size:
                    part = self.left.recv(min(1 << 20, size - len(heard)))
                    if not part:
                        raise ConnectionError("the other side has gone")
                    heard += part
                    if len(heard) == size == _SIZE.size:  # the length has come, an empty message ends here
                        size += _SIZE.unpack(heard)[0]
            if not out and len(heard) == size:
                return bytes(heard[_SIZE.size :])
            waiting = select.poll()
            if out:
                waiting.register(self.right, select.POLLOUT)
            if len(heard) < size:
                waiting.register(self.left, select.POLLIN)
            if not waiting.poll(600_000):
                raise TimeoutError("nothing from the ring for ten minutes")

    def add_up(self, x: np.ndarray) -> np.ndarray:
        """The sum of all members' arrays: chunks are reduced on their way round, then handed round."""
        if self.size == 1:
            return x
        chunks = np.array_split(x.astype(float, copy=True), self.size)
        for k in range(self.size - 1):
            heard = self._swap(chunks[(self.rank - k) % self.size].tobytes())
            chunks[(self.rank - k - 1) % self.size] += np.frombuffer(heard)
        for k in range(self.size - 1):
            heard = self._swap(chunks[(self.rank + 1 - k) % self.size].tobytes())
            chunks[(self.rank - k) % self.size] = np.frombuffer(heard)
        return np.concatenate(chunks)

    def most(self, value: int) -> int:
        """The largest of the members' values."""
        best = value
        for _ in range(self.size - 1):
            value = _SIZE.unpack(self._swap(_SIZE.pack(value)))[0]
            best = max(best, value)
        return best

    def close(self) -> None:
        for s in (self.right, self.left):
            if s is not None:
                s.close()


class Server:
    """A parameter server in the driver: workers push a gradient and get the weights of that moment, with no order among them.
    update(gradient) has to change the weights and return them, both flat; it is called under a lock."""

    def __init__(self, update: Callable[[np.ndarray], np.ndarray], weights: np.ndarray):
        self.update, self.weights, self.lock = update, weights, threading.Lock()
        self.listening = socket.create_server(("", 0))
        self.address = (_own_host(), self.listening.getsockname()[1])
        self.received = self.sent = self.steps = self.stale = 0
        threading.Thread(target=self._accept, daemon=True).start()

    def _accept(self) -> None:
        while True:
            try:
                s, _ = self.listening.accept()
            except OSError:
                return
            threading.Thread(target=self._serve, args=(s,), daemon=True).start()

    def _serve(self, s: socket.socket) -> None:
        with s:
            seen = 0
            while True:
                try:
                    data = _receive(s)
                except (ConnectionError, OSError):
                    return
                with self.lock:
                    if data:
                        self.received += len(data)
                        self.stale += self.steps - seen
                        self.weights = self.update(np.frombuffer(data))
                        self.steps += 1
                    seen = self.steps
                    self.sent += _send(s, self.weights.tobytes())

    def close(self) -> None:
        self.listening.close()


class Worker:
    """A task's line to the server."""

    def __init__(self, address: tuple[str, int]):
        self.line = socket.create_connection(address, timeout=600)

    def pull(self) -> np.ndarray:
        _send(self.line, b"")
        return np.frombuffer(_receive(self.line))

    def push(self, gradient: np.ndarray) -> np.ndarray:
        _send(self.line, gradient.astype(float).tobytes())
        return np.frombuffer(_receive(self.line))

    def close(self) -> None:
        self.line.close()


class Box:
    """Messages by name in a folder that both sides share. A message is moved there whole, and read as soon as it is there."""

    def __init__(self, uri: str):
        self.store, self.path = files.at(uri)
        self.store.create_dir(self.path, recursive=True)

    def post(self, name: str, data: bytes) -> None:
        part = f"{self.path}/{name}.part"  # names have one sender
        with self.store.open_output_stream(part, compression=None) as out:
            out.write(data)
        self.store.move(part, f"{self.path}/{name}")

    def take(self, name: str, check: Callable[[], None]) -> bytes:
        """Wait for a message. check is called about once a second meanwhile and raises if none will come."""
        pause, asked = 1e-4, time.monotonic()
        while True:
            try:
                with self.store.open_input_stream(f"{self.path}/{name}", compression=None) as f:
                    return f.read()
            except FileNotFoundError:
                if time.monotonic() - asked > 1:
                    check()
                    asked = time.monotonic()
                time.sleep(pause)
                pause = min(0.02, 1.2 * pause)

    def has(self, name: str) -> bool:
        return self.store.get_file_info(f"{self.path}/{name}").type.value != 0

    def latest(self, kind: str) -> int:
        """The largest n of messages named kind-n, -1 if there are none."""
        from pyarrow import fs

        names = [f.base_name.rpartition("-") for f in self.store.get_file_info(fs.FileSelector(self.path))]
        return max((int(n) for k, _, n in names if k == kind and n.isdigit()), default=-1)

    def drop(self, name: str) -> None:
        self.store.delete_file(f"{self.path}/{name}")
