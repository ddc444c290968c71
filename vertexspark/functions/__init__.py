"""Expressions shared by the engine and its SQL counterparts."""
