"""Search, counting and baseline operators."""
