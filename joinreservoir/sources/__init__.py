"""Tables, row ids and update logs."""
