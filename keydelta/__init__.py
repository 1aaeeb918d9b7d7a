"""keydelta: incremental maintenance of materialised views from key-addressed deltas."""

__version__ = "0.1.0"
