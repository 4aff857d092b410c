"""Training-data operators: packing, toxicity, chat, near-duplicates, mixing,
media, PII, licences, languages and embeddings.

Nothing else in the library imports this subpackage."""
