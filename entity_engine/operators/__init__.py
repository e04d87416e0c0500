"""Operators over annotated and unlabeled documents."""
