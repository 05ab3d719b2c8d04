"""Tables as record profiles, parties, file formats."""
