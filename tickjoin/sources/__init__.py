"""Tables, points, traces and streams."""
