"""The bank, searches, scores, attribution, cleaning, compression and indexes."""
