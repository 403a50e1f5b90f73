"""Tables, derived identities and scattered sites."""
