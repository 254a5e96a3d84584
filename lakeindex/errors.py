"""What can go wrong, by name."""


class IndexError_(Exception):
    """Base of all errors of this package."""


class ConfigError(IndexError_):
    """A configuration that does not fit the source."""


class StateError(IndexError_):
    """An operation that the index's state does not admit."""


class ConcurrentOpAborted(IndexError_):
    """Another writer committed first; the operation may be tried again."""


class LineageRequired(IndexError_):
    """Deleted source files can be handled only by indexes that keep lineage; refresh in full instead."""


class SourceChanged(IndexError_):
    """The source has another schema than the index recorded; refresh in full."""
