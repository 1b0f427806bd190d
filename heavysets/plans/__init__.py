"""Whole methods: physical strategies that give one exact result."""
