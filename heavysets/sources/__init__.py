"""Tables, text files and literals as inputs; sinks for results."""
