"""Training-data operators: identification, de-duplication, mixing, tokens and archives."""
