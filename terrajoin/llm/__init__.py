"""Operators for large text corpora: cleaning, deduplication, decontamination and tokenisation."""
