"""Corpus-preparation operators for training data; nothing else imports this subpackage."""
