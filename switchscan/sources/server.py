"""Serving batches of samples to a solution and taking its answers, as the evaluation does: GET a batch, POST an answer."""

from __future__ import annotations

import json
import time
import urllib.error
import urllib.request
from collections.abc import Callable
from http.server import BaseHTTPRequestHandler, ThreadingHTTPServer
from queue import Queue
from threading import Lock, Thread


class BatchLines:
    """Lines of a file by number; where a line begins is remembered, so reading on never starts over."""

    def __init__(self, path: str):
        self.path, self.begin = path.removeprefix("file://"), [0]

    def read(self, first: int, count: int) -> list[str]:
        out = []
        with open(self.path, "rb") as f:
            at = min(first, len(self.begin) - 1)
            f.seek(self.begin[at])
            while at < first + count and (line := f.readline()):
                if at >= first:
                    out.append(line.decode())
                at += 1
                if at == len(self.begin):
                    self.begin.append(f.tell())
        return out


class Preloader:
    """Reads a file of batches ahead in a thread of its own; at most ``ahead`` of them are kept until they are asked for."""

    def __init__(self, path: str, ahead: int = 64):
        self.queue: Queue = Queue(ahead)
        self.path = path.removeprefix("file://")
        Thread(target=self._fill, daemon=True).start()

    def _fill(self) -> None:
        with open(self.path) as f:
            for line in f:
                self.queue.put(line.rstrip("\n"))
        self.queue.put(None)

    def next(self) -> str | None:
        """The next batch, None after the last."""
        batch = self.queue.get()
        if batch is None:
            self.queue.put(None)
        return batch


class BatchServer:
    """``GET /data`` gives the next batch (404 after the last), ``POST /result`` takes the answer (s, d, event_s) of one window.

    ``answers`` are kept in the order in which they come. Measures: from the
    first batch sent to the last answer, and mean time from a batch to its answer.
    """

    def __init__(self, path: str, ahead: int = 64, port: int = 0):
        self.preload, self.sent, self.answers, self.lock = Preloader(path, ahead), [], [], Lock()
        outer = self

        class Handler(BaseHTTPRequestHandler):
            def _say(self, code: int, body: bytes = b"") -> None:
                self.send_response(code)
                self.send_header("Content-Type", "application/json")
                self.send_header("Content-Length", str(len(body)))
                self.end_headers()
                self.wfile.write(body)

            def do_GET(self) -> None:  # noqa: N802
                with outer.lock:
                    batch = outer.preload.next() if self.path == "/data" else None
                    if batch is not None:
                        outer.sent.append(time.time())
                self._say(404) if batch is None else self._say(200, batch.encode())

            def do_POST(self) -> None:  # noqa: N802
                answer = json.loads(self.rfile.read(int(self.headers["Content-Length"])))
                with outer.lock:
                    outer.answers.append((answer["s"], answer["d"], answer.get("event_s"), time.time()))
                self._say(204)

            def log_message(self, *_: object) -> None:
                pass

        self.http = ThreadingHTTPServer(("127.0.0.1", port), Handler)
        self.url = f"http://127.0.0.1:{self.http.server_address[1]}"
        Thread(target=self.http.serve_forever, daemon=True).start()

    def measures(self) -> dict:
        took = [got - sent for sent, (_, _, _, got) in zip(self.sent, self.answers)]
        return {"k0": self.answers[-1][3] - self.sent[0] if took else 0.0, "k1": sum(took) / max(len(took), 1), "n_outputs": len(self.answers)}

    def close(self) -> None:
        self.http.shutdown()
        self.http.server_close()


def pull(url: str, solution: Callable[[dict], list[tuple]], finish: Callable[[], list[tuple]] = list) -> int:
    """A client: batches go to ``solution``, which returns the answers that it has by now; ``finish`` gives the last ones. Returns the number of batches."""
    n = 0

    def post(answers: list[tuple]) -> None:
        for s, d, event_s in answers:
            body = json.dumps({"s": int(s), "d": bool(d), "event_s": None if event_s is None else int(event_s)}).encode()
            urllib.request.urlopen(urllib.request.Request(f"{url}/result", body, {"Content-Type": "application/json"}, method="POST")).close()

    while True:
        try:
            with urllib.request.urlopen(f"{url}/data") as r:
                batch = json.load(r)
        except urllib.error.HTTPError as e:
            if e.code != 404:
                raise
            post(finish())
            return n
        n += 1
        post(solution(batch))
