"""Incremental maintenance of the sums over streams: an extension of ours, the reference is batch only."""
