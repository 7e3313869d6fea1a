"""Tables, generated data, and stores for sketches and counters."""
