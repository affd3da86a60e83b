"""Dialects, byte ranges, rendered corpora, sniffing, the shared folder and the data source."""
