"""Tables, graph collections derived from them, and interchange formats."""
