"""Work queues on the driver: items are whole Spark jobs on patterns, never rows.

Workers set a scheduler pool of their queue; pools share the executors only in a session
started with ``spark.scheduler.mode=FAIR`` (``bench.py`` starts one), else jobs go first come, first served.

A worker never waits for a child: finished items enqueue their children (continuations), so
no schedule can deadlock.
"""

from __future__ import annotations

import queue
import threading
from collections.abc import Callable, Iterable

from pyspark import inheritable_thread_target
from pyspark.sql import SparkSession

#: ``work(item)`` returns the child items.
Work = Callable[[object], Iterable[object]]


def _threads(spark: SparkSession | None, targets: list[Callable[[], None]]) -> None:
    errors: list[BaseException] = []

    def guarded(target):
        def run():
            try:
                target()
            except BaseException as e:  # handed to the caller below
                errors.append(e)

        return inheritable_thread_target(spark)(run) if spark is not None else run

    threads = [threading.Thread(target=guarded(t), daemon=True) for t in targets]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    if errors:
        raise errors[0]


class _Counted:
    """A queue that ends when nothing is queued or running."""

    def __init__(self, queues: int, kind: Callable = queue.SimpleQueue) -> None:
        self.queues = [kind() for _ in range(queues)]
        self.open, self.lock = 0, threading.Condition()
        self.failed = False

    def put(self, item: object, home: int) -> None:
        with self.lock:
            self.open += 1
            self.queues[home % len(self.queues)].put(item)
            self.lock.notify()

    def get(self, home: int):
        """An item of the own queue, else of any other; None at the end."""
        with self.lock:
            while True:
                if self.failed:
                    return None
                for k in range(len(self.queues)):
                    q = self.queues[(home + k) % len(self.queues)]
                    if not q.empty():
                        return (home + k) % len(self.queues), q.get()
                if not self.open:
                    return None
                self.lock.wait()

    def done(self) -> None:
        with self.lock:
            self.open -= 1
            if not self.open:
                self.lock.notify_all()

    def fail(self) -> None:
        with self.lock:
            self.failed = True
            self.lock.notify_all()


def _queued(spark, roots: list, work: Work, workers: int, queues: int, pool: str, kind: Callable = queue.SimpleQueue) -> int:
    shared = _Counted(queues, kind)
    for i, root in enumerate(roots):
        shared.put(root, i)
    count = [0]

    def serve(me: int):
        def run():
            if spark is not None:
                spark.sparkContext.setLocalProperty("spark.scheduler.pool", f"{pool}{me % queues}")
            while (got := shared.get(me)) is not None:
                home, item = got
                try:
                    for child in work(item):
                        shared.put(child, home)
                    with shared.lock:
                        count[0] += 1
                except BaseException:
                    shared.fail()
                    raise
                finally:
                    shared.done()

        return run

    _threads(spark, [serve(i) for i in range(workers)])
    return count[0]


def _forked(spark, items: list, work: Work, free: threading.Semaphore) -> int:
    """Items of one depth on a team of workers that stays until all of the depth, and what lies below it, is done.

    The caller is always of the team, so a depth that finds no free worker goes on alone.
    """
    team = 1
    while team < len(items) and free.acquire(blocking=False):
        team += 1
    counts = [0] * team

    def serve(me: int):
        def go():
            for item in items[len(items) * me // team : len(items) * (me + 1) // team]:
                below = list(work(item))
                counts[me] += 1
                if below:
                    counts[me] += _forked(spark, below, work, free)

        return go

    if team == 1:
        serve(0)()
        return counts[0]
    try:
        _threads(spark, [serve(k) for k in range(team)])
    finally:
        for _ in range(team - 1):
            free.release()
    return sum(counts)


def run(spark: SparkSession | None, roots: list, work: Work, schedule: str = "queue", workers: int = 4, queues: int = 1, pool: str = "patterns-") -> int:
    """Process ``roots`` and all their descendants; returns how many items ran.

    serial: one after the other, depth first.  queue: one or several queues, idle workers take from any.
    stack: one queue that gives what came last, so workers take children before what waits above them.
    fixed: a depth takes what workers are free when it begins, deals its items to them once and holds them until it ends.
    static: roots are dealt to workers once, and descendants stay with their root's worker.
    """
    if schedule == "serial":
        todo, count = list(reversed(roots)), 0
        while todo:
            todo += reversed(list(work(todo.pop())))
            count += 1
        return count
    if schedule == "queue":
        return _queued(spark, roots, work, workers, queues, pool)
    if schedule == "stack":
        return _queued(spark, roots, work, workers, 1, pool, queue.LifoQueue)
    if schedule == "static":
        total = [0] * workers

        def own(me: int):
            def go():
                total[me] = run(None, roots[me::workers], work, "serial")

            return go

        _threads(spark, [own(i) for i in range(workers)])
        return sum(total)
    if schedule == "fixed":
        return _forked(spark, roots, work, threading.Semaphore(workers - 1))
    raise ValueError(f"unknown schedule {schedule}")


def queue_recursion_demo(n: int, workers: int = 4, queues: int = 1) -> tuple[int, int]:
    """The two-branch recursion as queue items without waiting: (items run, n-th term of 1, 1, 2, 3, 5, ...)."""
    lock, total = threading.Lock(), [0]

    def work(k):
        if k > 2:
            return [k - 1, k - 2]
        with lock:
            total[0] += 1
        return []

    return run(None, [n], work, "queue", workers, queues), total[0]
