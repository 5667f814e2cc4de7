"""Tables, parties made of them, and written intermediates."""
