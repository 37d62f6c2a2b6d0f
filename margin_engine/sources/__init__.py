"""Readers, sinks and the named problem frames."""
