"""Raw spatial formats: rendering features as text and parsing them back."""
