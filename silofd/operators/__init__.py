"""Partition measures, overlap counting, group arithmetic and re-encrypting chains."""
