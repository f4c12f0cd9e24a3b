"""Readers, sinks and adapters from stored tables to relations."""
