"""Training-data operators: cleaning, privacy, licences, mixing, scoring, extraction, tokenisation and deduplication."""
