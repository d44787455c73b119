"""Training-data operators (quality, dedup, secrets, tokens, ...).  Nothing outside this folder imports it."""
