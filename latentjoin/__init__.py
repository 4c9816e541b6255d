"""Latent-factor analytics on sparse interaction tables, as DataFrame, SQL, Arrow and streaming plans."""
