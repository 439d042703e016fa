"""Exports of small answers."""
