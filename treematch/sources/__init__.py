"""Shredders: tables, texts and markup as node tables; and the clustered node store."""
