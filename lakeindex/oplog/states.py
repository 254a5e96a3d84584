"""Life of an index: stable states, the operations between them, and which may run side by side."""

from __future__ import annotations

from lakeindex.errors import StateError

GONE, ACTIVE, DELETED = "DOES_NOT_EXIST", "ACTIVE", "DELETED"
STABLE = (GONE, ACTIVE, DELETED)

#: Operation, the stable state it starts from, the state while it runs, and the one it ends in.
TRANSITIONS = {
    "create": (GONE, "CREATING", ACTIVE),
    "refresh": (ACTIVE, "REFRESHING", ACTIVE),
    "optimize": (ACTIVE, "OPTIMIZING", ACTIVE),
    "delete": (ACTIVE, "DELETING", DELETED),
    "restore": (DELETED, "RESTORING", ACTIVE),
    "vacuum": (DELETED, "VACUUMING", GONE),
}
RUNNING = {running: op for op, (_, running, _) in TRANSITIONS.items()}
STATES = (*STABLE, *RUNNING)
#: States in which new queries use the last stable snapshot.
READABLE = (ACTIVE, "REFRESHING", "OPTIMIZING")


def begin(op: str, stable: str) -> str:
    """The state while ``op`` runs from a stable state."""
    start, running, _ = TRANSITIONS[op]
    if stable != start:
        raise StateError(f"{op} needs {start}, the index is {stable}")
    return running


def end(op: str) -> str:
    return TRANSITIONS[op][2]


def cancelled(state: str) -> str:
    """Where a running state goes when its operation is cancelled: back, but for a vacuum.

    What a vacuum may have deleted cannot come back, so its cancellation takes it to its end.
    """
    if state not in RUNNING:
        raise StateError(f"nothing to cancel in {state}")
    start, _, end = TRANSITIONS[RUNNING[state]]
    return end if RUNNING[state] == "vacuum" else start


def compatible(a: str, b: str) -> bool:
    """Whether two operations may be tried at once: both start from one state, and they do not lead apart for good.

    Vacuum takes away what restore needs, so these two are never compatible.
    """
    return TRANSITIONS[a][0] == TRANSITIONS[b][0] and {a, b} != {"restore", "vacuum"}


def matrix() -> list[tuple[str, str, bool]]:
    return [(a, b, compatible(a, b)) for a in TRANSITIONS for b in TRANSITIONS]
