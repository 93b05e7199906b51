"""Transaction sources: table encodings, text files, a market-basket generator."""
