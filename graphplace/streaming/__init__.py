"""Structured Streaming: request streams, windowed load, and admission with departure timers."""
